"""Markup, tags, sinks, SQL functions, giant documents."""

import pytest
from conftest import SMOKE
from pyspark.sql import functions as F

from treelake.functions.sqlext import register
from treelake.operators import relational as O
from treelake.operators import runs as R
from treelake.operators import sort as S
from treelake.plans import workloads as W
from treelake.sources import markup as M
from treelake.sources import sinks


def test_parse_repairs():
    rows = list(M.parse("<ul><li>a<li>b</ul><p>x<div>y</i></div><script>if(a<b){}</script><br>t<!-- c -->u"))
    assert [(r[2], r[4], r[6]) for r in rows] == [
        (0, "#document", None), (1, "ul", None), (2, "li", None), (3, "#text", "a"), (2, "li", None), (3, "#text", "b"), (1, "p", None), (2, "#text", "x"), (1, "div", None), (2, "#text", "y"),
        (1, "script", None), (2, "#text", "if(a<b){}"), (1, "br", None), (1, "#text", "tu"),
    ]
    assert len(list(M.parse(""))) == 1
    with pytest.raises(ValueError):
        list(M.parse("<a><b></a>", "xml"))


def test_xml_round_trip(spark):
    text = '<a id="1"><b>x &amp; y</b><b/><c>z</c></a>'
    docs = spark.createDataFrame([(1, text), (2, None)], "i long, t string")
    nodes = M.from_markup(docs, "i", "t", "xml")
    got = {r["tree_id"]: r["text"] for r in M.to_markup(nodes).collect()}
    assert got["1"] == '<a id="1"><b>x &amp; y</b><b></b><c>z</c></a>' and got["2"] == ""


def test_tags_close_behind_descendants(spark):
    rows = spark.createDataFrame([(0, 0, "r"), (1, 1, "a"), (2, 2, "b"), (3, 1, "c")], "seq long, depth int, type string").withColumns({"t": F.lit(1), "label": F.lit(None).cast("string"), "value": F.lit(None).cast("string")})
    tags = [(r["kind"], r["depth"], r["type"]) for r in M.to_tags(rows, ["t"]).orderBy("seq", "nth").collect()]
    assert tags == [(0, 0, "r"), (0, 1, "a"), (0, 2, "b"), (1, 2, None), (1, 1, None), (0, 1, "c"), (1, 1, None), (1, 0, None)]


def test_chunks_of_one_document(spark):
    kinds = [(0, "r"), (0, "a"), (1, None), (0, "b"), (0, "c"), (1, None), (1, None), (0, "d"), (1, None), (1, None)]
    rows = [(i // 3, i, k, t) for i, (k, t) in enumerate(kinds)]
    found = M.chunk_summaries(spark.createDataFrame(rows, "chunk int, seq long, kind int, type string")).collect()
    assert M.chunk_starts([(r["chunk"], r["closes"], r["opens"]) for r in found]) == {0: [], 1: ["r"], 2: ["r", "b"], 3: ["r"]}


def test_sorted_sink_and_key_range(spark, tmp_path):
    nodes = W.catalog(spark, SMOKE)
    sinks.write_sorted(nodes, f"{tmp_path}/t", partitions=4)
    assert sinks.read_sorted(spark, f"{tmp_path}/t").count() == nodes.count()
    keys = [bytes(r[0]) for r in nodes.select("abs_key").orderBy("abs_key").collect()]
    assert sinks.read_sorted(spark, f"{tmp_path}/t", keys[10], keys[60]).count() == 50
    assert sinks.read_sorted(spark, f"{tmp_path}/t", b"\xff").count() == 0
    runs = R.form_runs(nodes, 64, segments=1)
    sinks.write_runs(runs, f"{tmp_path}/runs")
    back, _ = R.merge_runs(sinks.read_runs(spark, f"{tmp_path}/runs").select(runs.columns))
    assert [bytes(r[0]) for r in back.orderBy("seq").select("abs_key").collect()] == keys


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("select count(*) from parse_tree('<p>a<b>c</b></p>')").first()[0] == 5
    assert [tuple(r) for r in spark.sql("select level, runs_before, runs_after from io_plan(262144, 128)").collect()] == [(1, 1033, 9), (2, 9, 1)]
    assert spark.sql("select ts_text(array(named_struct('from_v', 1, 'to_v', cast(null as int))))").first()[0] == "1-"


def test_navigation(spark):
    nodes = W.catalog(spark, SMOKE).cache()
    brand = nodes.where("depth = 1").orderBy("abs_key").limit(1)
    below = O.descendants(nodes, brand)
    assert O.children(nodes, brand).count() < below.count()
    assert O.ancestors(nodes, below.where("depth = 4")).where("depth = 1").count() == 1
    approx = {r["depth"]: r["keys"] for r in O.approx_keys(nodes).collect()}
    exact = {r["depth"]: r["count"] for r in nodes.groupBy("depth").count().collect()}
    assert all(abs(approx[d] - n) <= max(2, 0.1 * n) for d, n in exact.items())
    assert len(O.sample_bounds(nodes, 4, 0.5)) == 3


def test_walk_of_large_and_deep_tables(spark):
    star = spark.range(100_051).selectExpr("id as node_id", "if(id = 0, null, 0) as parent_id")
    chain = spark.range(130).selectExpr("id as node_id", "nullif(id, 0) - 1 as parent_id")
    assert {(r[0], r[1]) for r in O.walk(spark, star).groupBy("depth").count().collect()} == {(0, 1), (1, 100_050)}
    for small in (0, 1000):
        table = chain.where("node_id < 12") if not small else chain
        assert {r["node_id"]: r["depth"] for r in O.walk(spark, table, small).collect()} == {i: i for i in range(table.count())}
    ring = spark.createDataFrame([(0, None), (1, 0), (1, 2), (2, 1)], "node_id long, parent_id long")
    for small in (0, 1000):
        with pytest.raises(Exception, match="(?i)cycle|recursion"):
            O.walk(spark, ring, small).collect()
    assert O.walk(spark, chain.where("false")).count() == 0


@pytest.mark.parametrize("name", ["recursive_depths", "recursive_depths_all"])
def test_recursive_depths_match_sql(spark, duck, name, monkeypatch):
    from conftest import rows_of

    import treelake.queries_relational  # noqa: F401
    from treelake.queries import ORACLE, QUERIES

    for small in (O.SMALL_TABLE, 0):
        monkeypatch.setattr(O, "SMALL_TABLE", small)
        monkeypatch.setattr(O.walk, "__defaults__", (small,))
        assert rows_of(QUERIES[name](spark, SMOKE).toPandas()) == rows_of(duck.execute(ORACLE[name]).df())


def test_json_nested_deep(spark):
    deep = 40
    rows = spark.createDataFrame([(1, '{"k":' * deep + "7" + "}" * deep), (2, "[[]]"), (3, None)], "id long, props string")
    out = M.from_json_tree(rows, "id", "props")
    last = out.where("tree_id = '1'").orderBy("depth", ascending=False).first()
    assert (last["depth"], last["path"], last["value"]) == (deep, "$" + "/k" * deep, "7")
    assert out.where("tree_id = '1'").count() == deep + 1


def test_long_paths_keep_their_tail(spark, duck, tmp_path):
    from conftest import rows_of

    import treelake.queries_relational  # noqa: F401
    from treelake.queries import ORACLE, QUERIES

    urls = ["http://h.example/" + "/".join(f"s{i}" for i in range(n)) for n in (0, 1, 99, 100, 150)]
    spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").write.parquet(f"{tmp_path}/pages.parquet")
    cursor = duck.cursor()
    cursor.execute("create schema if not exists long_paths; set schema = 'long_paths'")
    cursor.execute(f"create or replace view long_paths.pages as select * from '{tmp_path}/pages.parquet/*.parquet'")
    assert rows_of(QUERIES["fn_arrays_paths"](spark, str(tmp_path)).toPandas()) == rows_of(cursor.execute(ORACLE["fn_arrays_paths"]).df())


def test_strategy_choice(spark):
    assert S.choose_strategy(W.bench_items(spark, SMOKE).where("depth = 0")) == "path"
    assert S.choose_strategy(W.sales(spark, SMOKE, key_pad=180)) == "rank"
    assert S.large_subtrees(W.catalog(spark, SMOKE), pack_rows=100)[1] >= 0


@pytest.mark.parametrize("format", sinks.PLAIN)
def test_plain_formats(spark, tmp_path, format):
    nodes = W.catalog(spark, SMOKE)
    sinks.write_plain(nodes, f"{tmp_path}/{format}", format)
    reader = spark.read.option("header", True) if format == "csv" else spark.read
    back = reader.format(format).load(f"{tmp_path}/{format}")
    assert back.count() == nodes.count()
    if format in ("csv", "json"):
        want = {r[0] for r in nodes.select(F.hex("abs_key")).collect()}
        assert {r[0] for r in back.select("abs_key").collect()} == want


def test_sibling_prefetch(spark):
    runs = R.form_runs(W.generate_tree(spark, 3, 60, regular=True), 16, segments=1)
    rows = R.sibling_prefetch(runs).collect()
    assert rows and all(r["pages"] == r["runs"] == r["last_run"] - r["first_run"] + 1 for r in rows)
