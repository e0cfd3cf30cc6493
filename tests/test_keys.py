"""Order of encoded keys, sets of versions, key specifications."""

import random

import pytest
from pyspark.sql import functions as F

from treelake.functions import encode as enc
from treelake.functions import timeset as ts
from treelake.plans.keys import KeyRule, KeySpec, Part, annotate_keys, compose_abs_key


@pytest.mark.parametrize(
    ("kind", "type_", "values"),
    [
        ("long", "long", [None, -(2**63), -2, -1, 0, 9, 10, 2**63 - 1]),
        ("string", "string", [None, "", "\x00", "\x00a", "A", "Brand#10", "Brand#2", "a", "aa", "z", "é", "￮", "\U0001f600"]),
        ("double", "double", [None, float("-inf"), -1.5, -0.25, 0.0, 0.25, 3.0, float("inf")]),
    ],
)
def test_encoding_keeps_order(spark, kind, type_, values):
    shuffled = values[:]
    random.Random(3).shuffle(shuffled)
    df = spark.createDataFrame([(v,) for v in shuffled], f"v {type_}")
    got = [r[0] for r in df.orderBy(enc.local_key([(F.col("v"), kind)])).collect()]
    assert got == values


def test_components_and_prefixes(spark):
    rnd = random.Random(2)
    rows = [(rnd.choice(["", "a", "a\x00", "ab", "b"]), rnd.randint(-3, 3), i) for i in range(200)]
    df = spark.createDataFrame(rows, "a string, b long, i long")
    got = [tuple(r) for r in df.orderBy(enc.local_key([(F.col("a"), "string"), (F.col("b"), "long")], tie=F.col("i"))).collect()]
    assert got == sorted(rows)
    up, low = enc.local_key([(F.lit("x"), "string")]), enc.local_key([(F.lit("y"), "string")])
    flags = spark.range(1).select(enc.is_ancestor(up, F.concat(up, low)), enc.compare_abs(up, F.concat(up, low)), enc.compare_abs(low, up), F.concat(up, low) < enc.upper_bound(up)).first()
    assert tuple(flags) == (True, -1, 1, True)


def test_unkeyed_follow_keyed(spark):
    df = spark.createDataFrame([("u1", None, 0), ("b", "b", 1), ("u2", None, 2), ("a", "a", 3)], "n string, k string, pos long")
    key = F.when(F.col("k").isNull(), enc.unkeyed_key(F.col("pos"))).otherwise(enc.local_key([(F.col("k"), "string")]))
    assert [r[0] for r in df.orderBy(key).select("n").collect()] == ["a", "b", "u1", "u2"]


def test_time_sets(spark):
    one = spark.range(1)
    s = ts.ts_one(1)
    closed = ts.ts_close(s, F.lit(3))
    got = one.select(
        ts.ts_text(s), ts.ts_text(closed), ts.ts_text(ts.ts_add(closed, F.lit(3))), ts.ts_text(ts.ts_add(closed, F.lit(5))), ts.ts_contains(closed, F.lit(2)), ts.ts_contains(closed, F.lit(3)),
        ts.ts_len(s, F.lit(4)), ts.ts_text(ts.ts_union(closed, ts.ts_one(5), F.lit(6))), ts.ts_text(ts.ts_minus(s, closed, F.lit(6))),
    ).first()
    assert tuple(got) == ("1-", "1-2", "1-", "1-2,5-", True, False, 4, "1-2,5-", "3-")


def test_specification():
    with pytest.raises(ValueError):
        KeySpec((KeyRule(("a",), ()), KeyRule(("a",), ())))
    spec = KeySpec((KeyRule(("r",), ()), KeyRule(("r", "p"), (Part("attr", "id"),)), KeyRule(("r", "x", "y"), (Part("label"),))))
    with pytest.raises(ValueError):
        spec.validate("archive")
    assert spec.frontier() == {("r", "p"), ("r", "x", "y")}


def test_annotation_and_composition(spark):
    cols = "tree_id string, node_id string, parent_id string, depth int, pos long, type string, label string, value string, attrs map<string,string>, types array<string>, ancestors array<string>"
    rows = [
        ("t", "r", None, 0, 0, "r", "", None, {}, ["r"], ["r"]),
        ("t", "p1", "r", 1, 0, "p", "", None, {}, ["r", "p"], ["r", "p1"]),
        ("t", "p2", "r", 1, 1, "p", "", None, {}, ["r", "p"], ["r", "p2"]),
        ("t", "k1", "p1", 2, 0, "key", "", "zz", {}, ["r", "p", "key"], ["r", "p1", "k1"]),
        ("t", "k2", "p2", 2, 0, "key", "", "aa", {}, ["r", "p", "key"], ["r", "p2", "k2"]),
    ]
    nodes = spark.createDataFrame(rows, cols)
    spec = KeySpec((KeyRule(("r",), ()), KeyRule(("r", "p"), (Part("descendant", "key"),))))
    keyed = annotate_keys(nodes, spec)
    for method in ("levels", "doubling"):
        order = [r[0] for r in compose_abs_key(keyed, method).orderBy("abs_key").select("node_id").collect()]
        assert order == ["r", "p2", "k2", "p1", "k1"]
