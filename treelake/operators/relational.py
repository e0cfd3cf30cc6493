"""Navigation and relational operators on node tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.timeset import ts_contains
from ..plans.staging import number_rows, stage
from .sort import key_prefix

MAX_BROADCAST = 100_000


def project(nodes: DataFrame, cols: list[str]) -> DataFrame:
    return nodes.select(*cols)


def at_depth(nodes: DataFrame, d: int) -> DataFrame:
    return nodes.where(F.col("depth") == d)


def of_type(nodes: DataFrame, t: str) -> DataFrame:
    return nodes.where(F.col("type") == t)


def key_between(nodes: DataFrame, lo: Column, hi: Column) -> DataFrame:
    """lo <= key < hi; on a sorted table most row groups are skipped."""
    return nodes.where((F.col("abs_key") >= lo) & (F.col("abs_key") < hi))


def children(nodes: DataFrame, of: DataFrame) -> DataFrame:
    return nodes.join(of.select(F.col("node_id").alias("parent_id")), "parent_id", "left_semi")


def parents(nodes: DataFrame, of: DataFrame) -> DataFrame:
    return nodes.join(of.select(F.col("parent_id").alias("node_id")).where("node_id is not null"), "node_id", "left_semi")


def siblings(nodes: DataFrame, of: DataFrame) -> DataFrame:
    """Other children of the same parents."""
    near = nodes.join(of.select("parent_id").distinct(), "parent_id", "left_semi")
    return near.join(of.select("node_id"), "node_id", "left_anti")


def descendants(nodes: DataFrame, of: DataFrame) -> DataFrame:
    """Nodes below any of a set: an equi-join on the key prefix at each depth that the set has."""
    depths = [r[0] for r in of.select("depth").distinct().collect()]
    out = None
    for d in sorted(depths):
        tops = of.where(F.col("depth") == d).select(F.col("abs_key").alias("top"))
        hit = nodes.where(F.col("depth") > d).withColumn("top", key_prefix("keys", d)).join(tops, "top", "left_semi").drop("top")
        out = hit if out is None else out.unionByName(hit)
    out = nodes.where(F.lit(False)) if out is None else out
    return out.dropDuplicates(["node_id"]) if len(depths) > 1 else out


def ancestors(nodes: DataFrame, of: DataFrame) -> DataFrame:
    """Nodes above any of a set: their proper key prefixes, joined by key."""
    steps = F.transform(F.sequence(F.lit(1), F.size("keys") - 1), lambda n: F.aggregate(F.slice("keys", F.lit(1), n), F.unhex(F.lit("")), lambda a, k: F.concat(a, k)))
    wanted = of.where(F.size("keys") > 1).select(F.explode(steps).alias("abs_key")).distinct()
    return nodes.join(wanted, "abs_key", "left_semi")


def select_path(nodes: DataFrame, types: DataFrame, pattern: str) -> DataFrame:
    """Nodes whose path of types (types: node_id, path) fits; * is one step and // any number."""
    regex = "^" + pattern.strip("/").replace("//", "/(?:[^/]+/)*").replace("*/", "[^/]+/").replace("(?:[^/]+/)[^/]+/", "(?:[^/]+/)*") + "$"
    return nodes.join(types, "node_id").where(F.col("path").rlike(regex)).drop("path")


def join_payload(nodes: DataFrame, side: DataFrame, on: str | list[str], how: str = "inner", hint: str | None = None) -> DataFrame:
    """Join a payload table: hint shuffle_hash or merge; broadcast only up to MAX_BROADCAST rows."""
    if hint == "broadcast":
        if side.limit(MAX_BROADCAST + 1).count() <= MAX_BROADCAST:
            side = F.broadcast(side)
    elif hint:
        side = side.hint(hint)
    return nodes.join(side, on, how)


def match_rules(rows: DataFrame, rules: DataFrame, condition: Column) -> DataFrame:
    """Theta join with a small rule table, whose size is checked."""
    if rules.limit(MAX_BROADCAST + 1).count() > MAX_BROADCAST:
        raise ValueError("too many rules for a nested-loop join")
    return rows.join(F.broadcast(rules), condition)


def present_in(a: DataFrame, b: DataFrame, key: str = "abs_key") -> DataFrame:
    return a.join(b.select(key), key, "left_semi")


def missing_in(a: DataFrame, b: DataFrame, key: str = "abs_key") -> DataFrame:
    return a.join(b.select(key), key, "left_anti")


def alive_at(archive: DataFrame, calendar: DataFrame, v: str = "v") -> DataFrame:
    """Archive rows beside every version of a small calendar that they stand in."""
    return archive.join(F.broadcast(calendar), ts_contains(F.col("eff"), F.col(v)))


def as_of(facts: DataFrame, versions: DataFrame, ts: str, value: str, by: list[str]) -> DataFrame:
    """Each fact with the latest value at or before its time, by one sort of both (no range join)."""
    a = facts.withColumns({value: F.lit(None).cast(versions.schema[value].dataType), "side__": F.lit(1)})
    b = versions.select(*by, ts, value, F.lit(0).alias("side__"))
    w = Window.partitionBy(*by).orderBy(ts, "side__").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last(value, True).over(w)).where("side__ = 1").drop("side__")


def subtree_agg(nodes: DataFrame, depth: int, /, **fns: Column) -> DataFrame:
    """Aggregates over the subtree of each node at a depth."""
    return nodes.where(F.col("depth") >= depth).groupBy(key_prefix("keys", depth).alias("abs_key")).agg(*[c.alias(n) for n, c in fns.items()])


def totals_by_level(rows: DataFrame, levels: list[str], /, **fns: Column) -> DataFrame:
    return rows.rollup(*levels).agg(*[c.alias(n) for n, c in fns.items()], F.grouping_id().cast("long").alias("level_id"))


def union_all(parts: list[DataFrame]) -> DataFrame:
    """All rows of tables of the same columns, by name."""
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def pack_children(nodes: DataFrame, value: str = "value") -> DataFrame:
    """Children's values as one array for each parent, by key."""
    item = F.struct(F.element_at("keys", -1).alias("k"), F.col(value).alias("v"))
    return nodes.where("parent_id is not null").groupBy("parent_id").agg(F.transform(F.array_sort(F.collect_list(item)), lambda x: x["v"]).alias("children"))


def approx_keys(nodes: DataFrame, rsd: float = 0.02) -> DataFrame:
    return nodes.groupBy("depth").agg(F.approx_count_distinct("abs_key", rsd).alias("keys"))


def sample_bounds(nodes: DataFrame, parts: int, fraction: float = 0.1, seed: int = 1) -> list[bytes]:
    """Boundaries of about equal parts from a sample: the quantiles of its order, found by a distributed numbering; parts - 1 keys reach the driver."""
    drawn = nodes.select("abs_key") if fraction >= 1 else nodes.select("abs_key").sample(fraction=fraction, seed=seed)
    ranked = number_rows(drawn, [F.col("abs_key")], name="place")
    n = ranked.count()
    wanted = sorted({-(-n * i // parts) for i in range(1, parts)} - {n})
    return [bytes(r[0]) for r in ranked.where(F.col("place").isin(wanted)).orderBy("place").select("abs_key").collect()] if n else []


def first_and_last_children(nodes: DataFrame) -> DataFrame:
    """Each parent's first and last child by key."""
    return nodes.where("parent_id is not null").groupBy("parent_id").agg(F.min_by("label", "abs_key").alias("first_child"), F.max_by("label", "abs_key").alias("last_child"), F.count("*").alias("children"))


def canonical_text(nodes: DataFrame, depth: int, columns: list[str] | None = None) -> DataFrame:
    """One text for the subtree of each node at a depth: its rows in key order, depths relative, so that equal sets of children give equal texts."""
    row = F.struct("abs_key", F.concat_ws("\x01", (F.col("depth") - depth).cast("string"), *[F.coalesce(F.col(c), F.lit("")) for c in columns or ["type", "label", "value"]]).alias("text"))
    packed = nodes.where(F.col("depth") >= depth).groupBy(key_prefix("keys", depth).alias("abs_key")).agg(F.array_sort(F.collect_list(row)).alias("rows"))
    return packed.select("abs_key", F.array_join(F.transform("rows", lambda r: r["text"]), "\x02").alias("canonical"))


#: Rows of a parent/child table up to which one recursive query walks it.
SMALL_TABLE = 100_000


def walk(spark, edges: DataFrame, small: int = SMALL_TABLE) -> DataFrame:
    """Depth of every node that a root reaches in a parent/child table: small ones by a recursive query, large ones by staged joins, one a level."""
    edges = stage(edges.select("node_id", "parent_id"), "walk-edges")
    rows = edges.count()
    if rows <= small:
        # a path longer than the table has a cycle: the query then fails, as the loop below does
        return spark.sql(
            f"""with recursive walk(node_id, depth) max recursion level {rows + 1} as (
                  select node_id, 0 from {{e}} where parent_id is null
                  union all select e.node_id, w.depth + 1 from walk w join {{e}} e on e.parent_id = w.node_id)
                select node_id, depth from walk""",
            e=edges,
        )
    out = level = edges.where("parent_id is null").select("node_id", F.lit(0).alias("depth"))
    for depth in range(1, rows + 1):
        above = level.select(F.col("node_id").alias("parent_id"))
        level = stage(edges.join(above, "parent_id").select("node_id", F.lit(depth).alias("depth")), "walk-level")
        if level.isEmpty():
            return out
        out = out.unionByName(level)
    raise ValueError("the links form a cycle")


def top_children(nodes: DataFrame, k: int) -> DataFrame:
    """The first k children of each parent; the window group limit cuts before the shuffle."""
    w = Window.partitionBy("parent_id").orderBy("abs_key")
    return nodes.where("parent_id is not null").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


