"""Archives: the worked example, every version read back, streams, changes."""

import random

from conftest import SMOKE, rows_of
from pyspark.sql import functions as F

from treelake.functions.encode import local_key, unkeyed_key
from treelake.functions.timeset import ts_text
from treelake.operators import archive as A
from treelake.operators.baselines import diff_local
from treelake.operators.runs import form_runs
from treelake.plans import workloads as W
from treelake.queries import QUERIES
from treelake.streaming import events as E
from treelake.streaming.versions import ArchiveStore, stream_versions

COLS = "path array<string>, value string"


def tree(spark, rows):
    """Nodes from (path, value) rows; the id is the path."""
    df = spark.createDataFrame(rows, COLS)
    keys = F.transform("path", lambda x: local_key([(x, "string")]))
    depth = F.size("path") - 1
    return df.select(
        F.array_join("path", "/").alias("node_id"), F.when(depth > 0, F.array_join(F.slice("path", F.lit(1), depth), "/")).alias("parent_id"), depth.alias("depth"), F.lit("node").alias("type"), F.element_at("path", -1).alias("label"),
        "value", keys.alias("keys"), F.aggregate(keys, F.unhex(F.lit("")), lambda a, k: F.concat(a, k)).alias("abs_key"),
    )


def simple(spark, paths):
    return tree(spark, [(("root/" + p).strip("/").split("/"), None) for p in paths])


def test_worked_example(spark):
    v1 = simple(spark, ["", "A", "A/x", "A/y", "B"])
    v2 = simple(spark, ["", "A", "A/x", "B", "C"])
    v3 = simple(spark, ["", "A", "A/Q", "A/x", "C"])
    for how in ("join", "scan"):
        two = A.build_archive({1: v1, 2: v2}, exec=how)
        own = {r[0]: r[1] for r in A.own_times(two).select("node_id", ts_text(F.col("own"))).collect()}
        assert own == {"root": "1-", "root/A": None, "root/A/x": None, "root/A/y": "1-1", "root/B": None, "root/C": "2-"}
        three = A.build_archive({1: v1, 2: v2, 3: v3}, exec=how)
        own = {r[0]: r[1] for r in A.own_times(three).select("node_id", ts_text(F.col("own"))).collect()}
        assert own == {"root": "1-", "root/A": None, "root/A/Q": "3-", "root/A/x": None, "root/A/y": "1-1", "root/B": "1-2", "root/C": "2-"}


def test_every_version_is_read_back(spark):
    rnd = random.Random(4)
    versions, sets = {}, {}
    for t in range(1, 5):
        paths = {""} | {a for a in "abc" if rnd.random() < 0.6}
        paths |= {f"{a}/{i}" for a in paths - {""} for i in range(4) if rnd.random() < 0.5}
        versions[t], sets[t] = simple(spark, sorted(paths)), {("root/" + p).strip("/") for p in paths}
    archive = A.build_archive(versions)
    for t, expected in sets.items():
        assert {r[0] for r in A.retrieve(archive, t).select("node_id").collect()} == expected
    assert archive.select("abs_key").distinct().count() == archive.count()


def test_vanished_and_back_and_empty(spark):
    one, none = simple(spark, ["", "a"]), simple(spark, [""])
    archive = A.build_archive({1: one, 2: none, 3: one})
    assert {r[0]: r[1] for r in archive.select("node_id", ts_text(F.col("eff"))).collect()} == {"root": "1-", "root/a": "1-1,3-"}
    gone = A.build_archive({1: one, 2: one.where(F.lit(False))})
    assert {r[0] for r in gone.select(ts_text(F.col("eff"))).collect()} == {"1-1"}


def test_changed_contents_are_alternatives(spark):
    vs = {t: tree(spark, [(["r"], "0"), (["r", "a"], v), (["r", "a", "x"], "1")] + ([(["r", "b"], None)] if t != 2 else [])) for t, v in enumerate(["old", "new", "old", None], 1)}
    for how in ("join", "scan"):
        archive = A.build_archive(vs, exec=how)
        for t, v in vs.items():
            assert sorted(map(str, A.retrieve(archive, t).select("label", "value").collect())) == sorted(map(str, v.select("label", "value").collect()))
        sets = {(r[0], r[1]): r[2] for r in archive.select("label", "value", ts_text(F.col("eff"))).collect()}
        assert sets == {("r", "0"): "1-", ("a", "old"): "1-1,3-3", ("a", "new"): "2-2", ("a", None): "4-", ("x", "1"): "1-", ("b", None): "1-1,3-"}
        own = {(r[0], r[1]): r[2] for r in A.own_times(archive).select("label", "value", ts_text(F.col("own"))).collect()}
        assert own["x", "1"] is None and own["a", "new"] == "2-2"
        first = A.build_archive(vs, exec=how, frontier="keep")
        assert {r[0]: r[1] for r in first.select("label", "value").collect()} == {"r": "0", "a": "old", "x": "1", "b": None}


def test_runs_merge_into_an_archive(spark):
    v1, v2 = (W.catalog(spark, SMOKE).where((F.col("depth") < 4) | (F.xxhash64("label") % 5 != k)) for k in (1, 2))
    base = A.build_archive({1: v1})
    want = sorted(map(str, A.merge_version(base, v2, 2).select("abs_key", "eff").collect()))
    runs = form_runs(v2, 64, segments=3)
    for fuse in (True, False):
        assert sorted(map(str, A.merge_runs_into(base, runs, 2, fuse).select("abs_key", "eff").collect())) == want


def test_unkeyed_append_and_by_value(spark):
    def version(values):
        base = simple(spark, [""])
        kids = spark.createDataFrame([(i, v) for i, v in enumerate(values)], "pos long, value string")
        key = unkeyed_key(F.col("pos"))
        root = F.array(local_key([(F.lit("root"), "string")]))
        rows = kids.select(F.concat(F.lit("k"), F.col("pos").cast("string")).alias("node_id"), F.lit("root").alias("parent_id"), F.lit(1).alias("depth"), F.lit("line").alias("type"), F.lit(None).cast("string").alias("label"), "value", F.concat(root, F.array(key)).alias("keys"), F.concat(root[0], key).alias("abs_key"))
        return base.unionByName(rows)

    vs = {1: version(["x", "x", "y"]), 2: version(["x", "z"])}
    lines = lambda a: sorted((r[0], r[1]) for r in a.where("type = 'line'").select("value", ts_text(F.col("eff"))).collect())
    assert lines(A.build_archive(vs, unkeyed="append", unkeyed_types=["line"])) == [("x", "1-1"), ("x", "1-1"), ("x", "2-"), ("y", "1-1"), ("z", "2-")]
    assert lines(A.build_archive(vs, unkeyed="by_value", unkeyed_types=["line"])) == [("x", "1-"), ("x", "1-1"), ("y", "1-1"), ("z", "2-")]


def test_changes(spark):
    a = tree(spark, [(["r"], "0"), (["r", "a"], "1"), (["r", "b"], "2"), (["r", "b", "c"], "3")])
    b = tree(spark, [(["r"], "0"), (["r", "a"], "9"), (["r", "d"], "4")])
    expected = [(r[0], r[1]) for r in diff_local([("r", "0"), ("a", "1"), ("b", "2"), ("c", "3")], [("r", "0"), ("a", "9"), ("d", "4")])]
    for prune in (None, 1):
        got = sorted((r["label"], r["op"]) for r in A.diff_versions(a, b, prune).collect())
        assert got == sorted(expected)
    assert sorted((r["label"], r["op"]) for r in A.topmost(A.diff_versions(a, b)).collect()) == [("a", "change"), ("b", "delete"), ("d", "insert")]


def test_store_and_stream(spark, tmp_path):
    vs = {1: simple(spark, ["", "A", "B"]), 2: simple(spark, ["", "A"]), 3: simple(spark, ["", "A", "C"])}
    for t, v in vs.items():
        v.write.parquet(f"{tmp_path}/in/v={t:02d}")
    store = ArchiveStore(spark, f"{tmp_path}/archive")
    schema = vs[1].withColumn("v", F.lit(1)).schema
    for _ in range(2):  # a replay changes nothing
        stream_versions(spark, f"{tmp_path}/in", schema, store, f"{tmp_path}/check{_}").awaitTermination()
    assert store.versions() == [1, 2, 3]
    batch = A.build_archive(vs)
    text = lambda a: sorted(tuple(r) for r in a.select("node_id", ts_text(F.col("eff"))).collect())
    assert text(store.read()) == text(batch)
    store.compact()
    assert store.versions() == [3]


def test_event_streams_match_batch(spark, tmp_path):
    rows = [(i, f"2024-01-{1 + i // 40:02d} {i % 24:02d}:{i % 60:02d}:00", i % 5) for i in range(200)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long").withColumn("ts", F.to_timestamp("ts"))
    events.repartition(3).write.parquet(f"{tmp_path}/events")
    stream = spark.readStream.schema(events.schema).parquet(f"{tmp_path}/events")
    q = E.hourly(stream, "30 days").writeStream.outputMode("complete").format("memory").queryName("hourly_events").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/c").start()
    q.awaitTermination()
    assert sorted(map(tuple, spark.table("hourly_events").collect())) == sorted(map(tuple, E.hourly(events).collect()))
    assert E.sessions(events).agg(F.sum("events")).first()[0] == 200


def test_key_nodes_are_built_and_dropped(spark, monkeypatch):
    nodes = W.catalog(spark, SMOKE)
    spread = A.expand_keys(nodes).cache()
    again = A.compact_keys(spread, ["#key"])
    cols = ["node_id", "parent_id", "abs_key", "value"]
    assert spread.count() == 2 * nodes.count() - 1
    assert again.select(*cols).exceptAll(nodes.select(*cols)).count() == nodes.select(*cols).exceptAll(again.select(*cols)).count() == 0
    assert spread.groupBy("abs_key").count().where("count > 1").count() == 0
    compact, seen = A.compact_keys, []
    monkeypatch.setattr(A, "compact_keys", lambda n, types: seen.append(types) or compact(n, types))
    row = QUERIES["key_subtree_saving"](spark, SMOKE).first()
    assert seen and row["with_key_nodes"] == 2 * row["nodes"] - 1


def test_unsorted_diff_keeps_versions_off_the_driver(spark, duck, monkeypatch):
    from pyspark.sql import DataFrame

    from treelake.operators import baselines as B
    from treelake.queries import ORACLE

    def refuse(*_, **__):
        raise AssertionError("rows of a version reach the driver")

    monkeypatch.setattr(DataFrame, "toLocalIterator", refuse)
    monkeypatch.setattr(B, "PART_ROWS", 500)  # many parts give what one would
    got = QUERIES["diff_unsorted_v4_v5"](spark, SMOKE)
    assert got.rdd.getNumPartitions() > 4
    assert rows_of(got.toPandas()) == rows_of(duck.sql(ORACLE["diff_unsorted_v4_v5"]).df())


def test_generations_are_dropped_and_shuffles_released(spark, tmp_path, monkeypatch):
    from treelake.plans import staging
    from treelake.queries import sales_archive

    kept = spark.__dict__.pop("_treelake_archives", None)
    monkeypatch.setattr(staging, "shared_dir", lambda _: f"file://{tmp_path}")
    try:
        three = sales_archive(spark, SMOKE, 3)
        assert [p.name[:10] for p in tmp_path.iterdir()] == ["archive-v3"]
        five = sales_archive(spark, SMOKE, 5)
        assert sorted(p.name[:10] for p in tmp_path.iterdir()) == ["archive-v3", "archive-v5"]  # a query holds version 3
        want = A.build_archive({v: W.sales_version(spark, SMOKE, v) for v in range(1, 6)})
        text = lambda a: sorted(map(str, a.select("node_id", "value", ts_text(F.col("eff"))).collect()))
        assert three.count() and text(five) == text(want)
        disk = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager()
        shuffles = lambda: {b.name() for b in (disk.getAllBlocks().apply(i) for i in range(disk.getAllBlocks().size())) if b.isShuffle()}
        before = shuffles()
        staging.stage(spark.range(1000).repartition(3, "id"), "dealt")
        assert shuffles() <= before
    finally:
        spark.__dict__["_treelake_archives"] = kept or {}


def test_archive_is_built_part_by_part(spark, tmp_path, monkeypatch):
    from treelake import queries
    from treelake.plans import staging

    kept = spark.__dict__.pop("_treelake_archives", None)
    monkeypatch.setattr(staging, "shared_dir", lambda _: f"file://{tmp_path}")
    monkeypatch.setattr(W, "PART_LINES", 1500)
    rows, staged = [], queries.stage
    monkeypatch.setattr(queries, "stage", lambda df, *a: rows.append((out := staged(df, *a)).count()) or out)
    try:
        archive = queries.sales_archive(spark, SMOKE, 3)
        assert [len(list(p.iterdir())) for p in tmp_path.iterdir()] == [5]  # one folder, without what the parts were built from
        want = A.build_archive({v: W.sales_version(spark, SMOKE, v) for v in (1, 2, 3)})
        cells = lambda a: sorted(map(str, a.select(*A.COLUMNS).collect()))
        assert cells(archive) == cells(want)
        assert len(rows) == 3 * 5 and max(rows) < want.count() / 2  # no merge holds the whole
    finally:
        spark.__dict__["_treelake_archives"] = kept or {}


def test_packed_keys_are_read_back(spark):
    nodes = W.texts(spark, SMOKE).select(*A.PAYLOAD, "abs_key")
    again = A.unpacked(A.packed(nodes)).select(*A.PAYLOAD, "abs_key")
    assert "keys" not in A.packed(nodes).columns
    assert again.exceptAll(nodes).count() == nodes.exceptAll(again).count() == 0
    one, two = (nodes.where(F.xxhash64("node_id") % 5 != k) for k in (1, 2))
    first = A.merge_version(A.empty_archive(one), one, 1)
    want = sorted(map(str, A.merge_version(first, two, 2).select(*A.COLUMNS).collect()))
    for how in ("join", "scan"):
        for version in (two, A.packed(two)):
            assert sorted(map(str, A.unpacked(A.merge_version(A.packed(first), version, 2, exec=how)).select(*A.COLUMNS).collect())) == want


def _in_parts(spark, tmp_path, monkeypatch, name):
    """A query's rows with SMOKE in four parts, and how many rows each table that it staged has."""
    from treelake import queries
    from treelake.plans import staging

    monkeypatch.setattr(staging, "shared_dir", lambda _: f"file://{tmp_path}")
    monkeypatch.setattr(W, "PART_LINES", 1500)
    kept, rows, staged = spark.__dict__.pop("_treelake_archives", None), [], queries.stage
    try:
        queries.archive_parts(spark, SMOKE, 9 if "unsorted" in name else 10)
        monkeypatch.setattr(queries, "stage", lambda df, *a: rows.append((out := staged(df, *a)).count()) or out)
        return rows_of(QUERIES[name](spark, SMOKE).toPandas()), rows
    finally:
        spark.__dict__["_treelake_archives"] = kept or {}


def test_unsorted_merge_goes_part_by_part(spark, duck, tmp_path, monkeypatch):
    from treelake.queries import ORACLE

    got, rows = _in_parts(spark, tmp_path, monkeypatch, "archive_merge_unsorted")
    assert got == rows_of(duck.sql(ORACLE["archive_merge_unsorted"]).df())
    assert len(rows) == 5 and sum(rows) == len(got[0]) and max(rows) < sum(rows) / 2


def test_own_times_go_part_by_part(spark, duck, tmp_path, monkeypatch):
    from treelake.queries import ORACLE

    got, rows = _in_parts(spark, tmp_path, monkeypatch, "archive_own_times")
    assert got == rows_of(duck.sql(ORACLE["archive_own_times"]).df())
    assert len(rows) == 5 and sum(rows) == len(got[0]) and max(rows) < sum(rows) / 2


def test_versions_are_merged_without_dealing_the_archive_again(spark, tmp_path, monkeypatch):
    from treelake import queries
    from treelake.plans import staging

    kept = spark.__dict__.pop("_treelake_archives", None)
    monkeypatch.setattr(staging, "shared_dir", lambda _: f"file://{tmp_path}")
    monkeypatch.setattr(W, "PART_LINES", 3000)
    monkeypatch.setattr(W, "BUCKET_LINES", 500)
    plans, staged = [], queries.stage

    def seen(df, *a):
        with staging.settings(spark, staging.BY_BUCKET):
            plans.append(df._jdf.queryExecution().executedPlan().toString())
        return staged(df, *a)

    monkeypatch.setattr(queries, "stage", seen)
    try:
        archive = queries.archive_parts(spark, SMOKE, 3)
        assert len(plans) == 3 * 3 and sum("FullOuter" in p for p in plans) == 2 * 3
        assert not any(x in p for p in plans for x in ("Exchange", "Sort ["))
        assert {len(p.inputFiles()) for p in archive} == {6}  # a file for each bucket
    finally:
        spark.__dict__["_treelake_archives"] = kept or {}


def test_presence_merges_only_the_sets_of_alternatives(spark):
    from treelake.functions.timeset import TYPE

    rows = [("a", [(1, 1), (3, None)]), ("b", [(1, 1)]), ("b", [(2, 4)]), ("c", [(2, None)])]
    up = A.presence(spark.createDataFrame(rows, f"node_id string, eff {TYPE}"))
    assert {r[0]: r[1] for r in up.select("node_id", ts_text(F.col("up"))).collect()} == {"a": "1-1,3-", "b": "1-4", "c": "2-"}
    assert "CASE WHEN (size(sets" in up._jdf.queryExecution().optimizedPlan().toString()
