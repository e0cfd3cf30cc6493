"""Driver queries against DuckDB on the smoke tables, and sorting against recursion."""

import pytest
from conftest import SMOKE, rows_of
from pyspark.sql import functions as F

import treelake.queries_relational  # noqa: F401
from treelake.operators import runs as R
from treelake.operators import sort as S
from treelake.plans import workloads as W
from treelake.queries import ORACLE, QUERIES

CHECKED = [
    "sort_sales_path", "sort_sales_rank", "sort_sales_pack", "sort_sales_runs", "sort_sales_stack", "flat_path_sort_sales", "run_sort_levelled", "run_sort_filled", "sort_catalog", "sort_supply_mixed_types",
    "sort_texts_unkeyed", "sort_dialogues_subtree_key", "sort_urls", "sort_events_presorted", "sort_vectors_side_payload", "flat_run_sort_bench", "sort_depth_9", "run_codec_markers", "run_codec_roundtrip",
    "check_sorted_violations", "outcomes_log_tree", "io_model_grid", "archive_unkeyed_by_value", "archive_frontier_keep", "diff_v4_v5", "select_path_sales", "descendants_of_nation", "ancestors_of_order", "as_of_version",
    "join_theta_price_band", "subtree_totals_rollup", "topk_children_per_parent", "sibling_rank", "recursive_depths", "fn_timesets", "fn_json_variant", "events_sessions_tree",
]


@pytest.mark.parametrize("name", CHECKED)
def test_query_matches_sql(spark, duck, name):
    assert rows_of(QUERIES[name](spark, SMOKE).toPandas()) == rows_of(duck.execute(ORACLE[name]).df())


def test_local_sort_agrees(spark):
    nodes = W.catalog(spark, SMOKE)
    a = {(r["node_id"], r["seq"]) for r in S.sort_tree(nodes, "local").select("node_id", "seq").collect()}
    b = {(r["node_id"], r["seq"]) for r in S.sort_tree(nodes, "path").select("node_id", "seq").collect()}
    assert a == b


def test_generated_tree_by_runs(spark):
    nodes = W.generate_tree(spark, depth=5, max_fanout=6, key_len=12, seed=7, min_fanout=1).cache()
    by_path = {(r[0], r[1]) for r in S.sort_tree(nodes, "path").select("node_id", "seq").collect()}
    for segments, memory in ((1, 16), (3, 40)):
        got, runs = R.run_sort(nodes, mem_nodes=memory, fan_in=3, segments=segments)
        assert {(r[0], r[1]) for r in got.select("node_id", "seq").collect()} == by_path
        assert R.duplication(runs).first()["most_in_a_run"] == 1
        gaps = R.sibling_run_span(runs.where("not seed")).where(F.col("last_run") - F.col("first_run") + 1 != F.col("runs"))
        assert segments > 1 or gaps.count() == 0


@pytest.mark.parametrize("memory", [12, 40, 100_000])
@pytest.mark.parametrize("segments", [1, 3, 7])
def test_runs_by_one_exchange(spark, segments, memory):
    """Segments begin below open ancestors and end within open ones: every node comes out once, with its payload."""
    nodes = W.generate_tree(spark, depth=5, max_fanout=6, key_len=12, seed=7, min_fanout=1).withColumn("value", F.col("node_id"))
    want = {(r[0], r[0], r[1]) for r in S.sort_tree(nodes, "path").select("node_id", "seq").collect()}
    for whole in (True, False):
        got = [tuple(r) for r in R.run_sort(nodes, mem_nodes=memory, segments=segments, whole_subtree=whole)[0].select("node_id", "value", "seq").collect()]
        assert len(got) == len(want) and set(got) == want
    counts = R.run_counters(nodes, memory, segments=segments).agg(F.sum("arrived"), F.sum("cross_cmp"), F.max("most_resident"), F.sum("seeds")).first()
    assert counts[0] == len(want) and counts[1] == 0 and counts[2] <= memory and (counts[3] > 0) == (segments > 1)


def test_pack_splits_no_subtree_within_the_budget(spark):
    nodes = W.generate_tree(spark, depth=5, max_fanout=6, key_len=12, seed=7, min_fanout=1)
    n = nodes.count()
    rows = [(bytes(r[0]), bytes(r[1])) for r in S.cut_prefix(nodes, 40).select("abs_key", "cut__").collect()]
    keys = sorted(k for k, _ in rows)
    size = {k: sum(x.startswith(k) for x in keys) for k in keys}
    assert len(rows) == n and len({c for _, c in rows}) > 5
    for key, cut in rows:
        assert key.startswith(cut) and (size[cut] <= 40 or cut == key)
        above = [k for k in keys if k != cut and cut.startswith(k)]
        assert all(size[k] > 40 for k in above)
    want = [(i, k) for i, k in enumerate(keys)]
    for strategy in ("path", "rank", "pack", "auto"):
        for payload in ("inline", "side"):
            got = S.sort_tree(nodes, strategy, keep=["abs_key"], payload=payload, pack_rows=40).collect()
            assert sorted((r["seq"], bytes(r["abs_key"])) for r in got) == want


def test_sibling_ranks(spark):
    nodes = W.catalog(spark, SMOKE)
    got = {(r["parent_id"], r["rank"]): bytes(r["abs_key"]) for r in S.sibling_ranks(nodes).collect()}
    assert len(got) == nodes.count()
    assert all(got[p, r - 1] < k for (p, r), k in got.items() if r)


def test_no_python_and_no_single_partition_in_production_plans(spark):
    nodes = W.sales(spark, SMOKE)
    plan = nodes.repartitionByRange("abs_key").sortWithinPartitions("abs_key")._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "SinglePartition" not in plan


def test_empty_tree(spark):
    empty = W.sales(spark, SMOKE).where(F.lit(False))
    for strategy in ("path", "rank", "pack", "stack"):
        assert S.sort_tree(empty, strategy).count() == 0


def test_made_up_queries_read_tables(spark, duck):
    for name in ("io_model_grid", "fn_timesets"):
        frame = QUERIES[name](spark, SMOKE)
        assert "orders.parquet" in " ".join(frame.inputFiles())
        assert rows_of(frame.toPandas()) == rows_of(duck.sql(ORACLE[name]).df())
