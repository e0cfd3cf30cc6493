"""Sets of version numbers as sorted arrays of closed intervals (from_v, to_v); to_v null: still open.

Pure column expressions.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

TYPE = "array<struct<from_v:int,to_v:int>>"


def ts_one(t: int | Column) -> Column:
    """The set that opens at t."""
    t = F.lit(t) if isinstance(t, int) else t
    return F.array(F.struct(t.cast("int").alias("from_v"), F.lit(None).cast("int").alias("to_v")))


def ts_close(s: Column, t: Column) -> Column:
    """End an open last interval before version t."""
    return F.transform(s, lambda i: F.struct(i["from_v"].alias("from_v"), F.coalesce(i["to_v"], (t - 1).cast("int")).alias("to_v")))


def ts_add(s: Column, t: Column) -> Column:
    """Make the set hold t and stay open; an interval that ended just before t goes on."""
    last = F.element_at(s, -1)
    head = F.slice(s, 1, F.size(s) - 1)
    grown = F.concat(head, F.array(F.struct(last["from_v"].alias("from_v"), F.lit(None).cast("int").alias("to_v"))))
    return F.when(last["to_v"].isNull(), s).when(last["to_v"] >= t - 1, grown).otherwise(F.concat(s, ts_one(t)))


def ts_contains(s: Column, v: Column) -> Column:
    return F.exists(s, lambda i: (i["from_v"] <= v) & (i["to_v"].isNull() | (i["to_v"] >= v)))


def ts_len(s: Column, now: Column) -> Column:
    """Number of versions in the set when now is the latest."""
    return F.aggregate(s, F.lit(0), lambda n, i: n + F.coalesce(i["to_v"], now) - i["from_v"] + 1)


def ts_versions(s: Column, now: Column) -> Column:
    """The versions themselves, as an array."""
    return F.flatten(F.transform(s, lambda i: F.sequence(i["from_v"], F.coalesce(i["to_v"], now))))


def ts_of(versions: Column, now: Column) -> Column:
    """The set of an array of versions; a run that reaches now is open."""
    sorted_v = F.array_sort(F.array_distinct(versions))
    start = F.array().cast(TYPE)

    def add(acc, v):
        last = F.try_element_at(acc, F.lit(-1))
        one = lambda a: F.array(F.struct(a.cast("int").alias("from_v"), v.cast("int").alias("to_v")))
        grown = F.concat(F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(0))), one(last["from_v"]))
        return F.when(F.coalesce(last["to_v"] == v - 1, F.lit(False)), grown).otherwise(F.concat(acc, one(v)))

    closed = F.aggregate(sorted_v, start, add)
    return F.transform(closed, lambda i: F.struct(i["from_v"].alias("from_v"), F.when(i["to_v"] == now, F.lit(None)).otherwise(i["to_v"]).cast("int").alias("to_v")))


def ts_merge(intervals: Column) -> Column:
    """The set of an array of intervals in any order: sorted, those that touch or overlap made one."""
    far = F.lit((1 << 31) - 2)
    closed = F.array_sort(F.transform(intervals, lambda i: F.struct(i["from_v"].alias("from_v"), F.coalesce(i["to_v"], far).alias("to_v"))))

    def add(acc, i):
        last = F.try_element_at(acc, F.lit(-1))
        grown = F.concat(F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(0))), F.array(F.struct(last["from_v"].alias("from_v"), F.greatest(last["to_v"], i["to_v"]).alias("to_v"))))
        return F.when(F.coalesce(last["to_v"] >= i["from_v"] - 1, F.lit(False)), grown).otherwise(F.concat(acc, F.array(i)))

    merged = F.aggregate(closed, F.array().cast(TYPE), add)
    return F.transform(merged, lambda i: F.struct(i["from_v"].alias("from_v"), F.when(i["to_v"] == far, F.lit(None)).otherwise(i["to_v"]).cast("int").alias("to_v")))


def ts_union(a: Column, b: Column, now: Column) -> Column:
    return ts_of(F.concat(ts_versions(a, now), ts_versions(b, now)), now)


def ts_minus(a: Column, b: Column, now: Column) -> Column:
    return ts_of(F.array_except(ts_versions(a, now), ts_versions(b, now)), now)


def ts_text(s: Column) -> Column:
    """Text such as 1-2,4- ."""
    return F.array_join(F.transform(s, lambda i: F.concat(i["from_v"].cast("string"), F.lit("-"), F.coalesce(i["to_v"].cast("string"), F.lit("")))), ",")
