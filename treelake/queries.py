"""Driver queries of the tree methods, each with SQL for the same rows.

Order is part of the result as seq, the place in preorder. Sorted archives are built once
a session and input.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import timeset as ts
from .operators import archive as A
from .operators import baselines as B
from .operators import runs as R
from .operators import sort as S
from .plans import cost
from .plans import workloads as W
from .plans.staging import drop_staged, load, read_staged, stage

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLE[name] = sql
        return fn

    return add


SHOWN = ["depth", "type", "label"]


def shown(rows: DataFrame) -> DataFrame:
    return rows.select(*SHOWN, "seq")


# --- SQL fragments -----------------------------------------------------------

TIED = "li as (select *, row_number() over (partition by l_orderkey, l_linenumber order by l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate) - 1 as tie from lineitem)"
SALES_ROWS = """n as (
  select 0 as depth, 'sales' as type, 'root' as label, null::varchar as value, null::varchar as k1, null::varchar as k2, null::bigint as k3, null::timestamp as k4, null::bigint as k5, null::bigint as k6, null::bigint as k7
  union all select 1, 'region', r_name, null, r_name, null, null, null, null, null, null from region
  union all select 2, 'nation', n_name, null, r_name, n_name, null, null, null, null, null from nation join region on n_regionkey = r_regionkey
  union all select 3, 'customer', c_custkey::varchar, c_name, r_name, n_name, c_custkey, null, null, null, null from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey
  union all select 4, 'order', o_orderkey::varchar, o_orderstatus, r_name, n_name, c_custkey, o_orderdate, o_orderkey, null, null from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey
  union all select 5, 'lineitem', l_linenumber::varchar || ':' || tie::varchar, l_partkey::varchar, r_name, n_name, c_custkey, o_orderdate, o_orderkey, l_linenumber, tie from li join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"""
SALES_ORDER = "k1 nulls first, k2 nulls first, k3 nulls first, k4 nulls first, k5 nulls first, k6 nulls first, k7 nulls first"
SALES_SORTED = f"with {TIED}, {SALES_ROWS} select depth, type, label, row_number() over (order by {SALES_ORDER}) - 1 as seq from n"


def preorder_sql(levels: str, keys: int) -> str:
    order = ", ".join(f"k{i} nulls first" for i in range(1, keys + 1))
    return f"with n as ({levels}) select depth, type, label, row_number() over (order by {order}) - 1 as seq from n"


# --- sorting -----------------------------------------------------------------

for _strategy in ("path", "rank", "pack", "runs", "stack"):
    query(f"sort_sales_{_strategy}", SALES_SORTED)(lambda spark, d, s=_strategy: S.sort_tree(W.sales(spark, d), s, keep=SHOWN))

query("sort_sales_auto", SALES_SORTED)(lambda spark, d: S.sort_tree(W.sales(spark, d), "auto", keep=SHOWN))
query("sort_sales_side_payload", SALES_SORTED)(lambda spark, d: S.sort_tree(W.sales(spark, d), "path", keep=SHOWN, payload="side"))
query("flat_path_sort_sales", SALES_SORTED)(lambda spark, d: shown(B.flat_path_sort(W.sales(spark, d))))
query("run_sort_levelled", SALES_SORTED)(lambda spark, d: shown(R.run_sort(W.sales(spark, d), mem_nodes=4096, fan_in=4)[0]))
query("run_sort_grouped", SALES_SORTED)(lambda spark, d: shown(R.merge_runs(stage(R.form_runs(W.sales(spark, d), 512, segments=1), "grouped"), "levelled", 3, group_merge=True)[0]))
query("run_sort_simple", SALES_SORTED)(lambda spark, d: shown(R.run_sort(W.sales(spark, d), mem_nodes=4096, whole_subtree=False)[0]))
query("run_sort_filled", SALES_SORTED)(lambda spark, d: shown(R.merge_runs(stage(R.form_runs(W.sales(spark, d), 8192, policy="fill"), "filled"))[0]))

query(
    "sort_catalog",
    preorder_sql(
        """select 0 as depth, 'catalog' as type, 'root' as label, null::varchar as k1, null::varchar as k2, null::int as k3, null::bigint as k4
        union all select distinct 1, 'brand', p_brand, p_brand, null, null, null from part union all select distinct 2, 'type', p_type, p_brand, p_type, null, null from part
        union all select distinct 3, 'size', p_size::varchar, p_brand, p_type, p_size, null from part union all select 4, 'part', p_partkey::varchar, p_brand, p_type, p_size, p_partkey from part""",
        4,
    ),
)(lambda spark, d: S.sort_tree(W.catalog(spark, d), "pack", keep=SHOWN))
query(
    "sort_catalog_complex_key",
    preorder_sql(
        """select 0 as depth, 'catalog' as type, 'root' as label, null::varchar as k1, null::varchar as k2, null::bigint as k3
        union all select distinct 1, 'line', p_brand || '|' || p_type, p_brand, p_type, null from part union all select 2, 'part', p_partkey::varchar, p_brand, p_type, p_partkey from part""",
        3,
    ),
)(lambda spark, d: S.sort_tree(W.catalog(spark, d, complex_key=True), "path", keep=SHOWN))
query(
    "sort_supply_mixed_types",
    preorder_sql(
        """select 0 as depth, 'supply' as type, 'root' as label, null::varchar as k1, null::varchar as k2, null::int as k3, null::bigint as k4, null::bigint as k5
        union all select 1, 'region', r_name, r_name, null, null, null, null from region
        union all select 2, 'nation', n_name, r_name, n_name, null, null, null from nation join region on n_regionkey = r_regionkey
        union all select 3, 'customer', c_custkey::varchar, r_name, n_name, 1, c_custkey, null from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey
        union all select 3, 'supplier', s_suppkey::varchar, r_name, n_name, 2, s_suppkey, null from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey
        union all select distinct 4, 'part', l_partkey::varchar, r_name, n_name, 2, s_suppkey, l_partkey from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey""",
        5,
    ),
)(lambda spark, d: S.sort_tree(W.supply(spark, d), "path", keep=SHOWN))
query(
    "sort_texts_unkeyed",
    """with l as (select doc_id, lang, source, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) as no from documents),
    n as (select 0 as depth, 'texts' as type, null::varchar as value, null::varchar as k1, null::varchar as k2, null::bigint as k3, null::bigint as k4
      union all select distinct 1, 'lang', null, lang, null, null, null from documents union all select distinct 2, 'source', null, lang, source, null, null from documents
      union all select 3, 'document', null, lang, source, doc_id, null from documents union all select 4, 'line', line, lang, source, doc_id, no from l)
    select depth, type, value, row_number() over (order by k1 nulls first, k2 nulls first, k3 nulls first, k4 nulls first) - 1 as seq from n""",
)(lambda spark, d: S.sort_tree(W.texts(spark, d), "pack").select("depth", "type", "value", "seq"))
query(
    "sort_dialogues_subtree_key",
    """with s as (select conv_id, string_agg(coalesce(text, ''), chr(10) order by turn, coalesce(text, '')) as k from conversations group by conv_id),
    n as (select 0 as depth, 'dialogues' as type, 'root' as label, null::varchar as k1, null::bigint as k2, null::bigint as k3
      union all select 1, 'conversation', conv_id::varchar, k, conv_id, null from s union all select 2, 'turn', turn::varchar, k, conv_id, turn from conversations join s using (conv_id))
    select depth, type, label, row_number() over (order by k1 nulls first, k2 nulls first, k3 nulls first) - 1 as seq from n""",
)(lambda spark, d: S.sort_tree(W.dialogues(spark, d), "path", keep=SHOWN))
query(
    "sort_urls",
    """with p as (select list_filter(list_concat(list_reverse(string_split(string_split(rest, '/')[1], '.')), string_split(rest, '/')[2:]), lambda x: x <> '') as path
      from (select regexp_extract(url, '^[^:]*://([^?#]*)', 1) as rest from pages)),
    n as (select distinct path[1:i] as pre, i as depth from (select path, unnest(generate_series(0, len(path))) as i from p))
    select depth::int as depth, case when depth = 0 then 'urls' else 'step' end as type, case when depth = 0 then 'root' else pre[-1] end as label, row_number() over (order by pre) - 1 as seq from n""",
)(lambda spark, d: S.sort_tree(W.urls(spark, d), "path", keep=SHOWN))
query(
    "sort_events_presorted",
    """with e as (select event_id, user_id, ts, ts::date as day, hour(ts) as h from events),
    n as (select 0 as depth, 'events' as type, 'root' as label, null::bigint as k1, null::date as k2, null::bigint as k3, null::timestamp as k4, null::bigint as k5
      union all select distinct 1, 'user', user_id::varchar, user_id, null, null, null, null from e union all select distinct 2, 'day', day::varchar, user_id, day, null, null, null from e
      union all select distinct 3, 'hour', h::varchar, user_id, day, h, null, null from e union all select 4, 'event', event_id::varchar, user_id, day, h, ts, event_id from e)
    select depth, type, label, row_number() over (order by k1 nulls first, k2 nulls first, k3 nulls first, k4 nulls first, k5 nulls first) - 1 as seq from n""",
)(lambda spark, d: S.sort_tree(W.events(spark, d), "path", keep=SHOWN))


@query(
    "sort_vectors_side_payload",
    """with n as (select 0 as depth, 'root' as label, null::int as k1, null::bigint as k2, null::bigint as dims union all select distinct 1, label::varchar, label, null, null from embeddings
      union all select 2, vec_id::varchar, label, vec_id, len(embedding) from embeddings)
    select depth, label, coalesce(dims, 0) as dims, row_number() over (order by k1 nulls first, k2 nulls first) - 1 as seq from n""",
)
def sort_vectors_side_payload(spark: SparkSession, d: str) -> DataFrame:
    """Keys are sorted alone; the vectors are joined afterwards."""
    rows = S.sort_tree(W.vectors(spark, d), "path").select("depth", "label", "seq")
    side = load(spark, d, "embeddings").select(F.lit(2).alias("depth"), F.col("vec_id").cast("string").alias("label"), F.size("embedding").cast("long").alias("dims"))
    return rows.join(side, ["depth", "label"], "left").select("depth", "label", F.coalesce("dims", F.lit(0)).alias("dims"), "seq")


query(
    "sort_bench_flat",
    """with n as (select 0 as depth, 'items' as type, 'root' as label, null::varchar as k1, null::bigint as k2 union all select 1, 'item', item_id::varchar, text, item_id from benchmark)
    select depth, type, label, row_number() over (order by k1 nulls first, k2 nulls first) - 1 as seq from n""",
)(lambda spark, d: S.sort_tree(W.bench_items(spark, d), "path", keep=SHOWN))


@query("flat_run_sort_bench", "select item_id::varchar as label, row_number() over (order by text, item_id) - 1 as seq from benchmark")
def flat_run_sort_bench(spark: SparkSession, d: str) -> DataFrame:
    items = W.bench_items(spark, d).where("depth = 1").withColumn("k", F.element_at("keys", -1))
    return B.flat_run_sort(items, "k", mem_records=8, fan_in=3)[0].select("label", "seq")


#: Fan-out of the regular trees of the key-length queries; the benchmark takes larger ones.
KEY_FAN_OUT = 9


def _regular_sql(length: int) -> str:
    """The generator's regular tree of five levels, every key of one length, in preorder."""
    return f"""with recursive t as (
      select 0 as depth, '0' as path, 'root' as label, []::struct(l varchar, n bigint)[] as ks
      union all select depth + 1, path || '/' || lpad(n::varchar, 6, '0'), k, list_append(ks, struct_pack(l := k, n := n))
      from (select t.*, g.n, substr(repeat(sha256('42/' || path || '/' || g.n::varchar), 6), 1, {length}) as k from t, generate_series(0, {KEY_FAN_OUT - 1}) as g(n) where depth < 4))
    select depth, 'level' || depth as type, label, row_number() over (order by ks) - 1 as seq from t"""


for _len in (5, 10, 20, 45, 90, 180):
    query(f"sort_key_len_{_len}", _regular_sql(_len))(lambda spark, d, n=_len: S.sort_tree(W.generate_tree(spark, 5, KEY_FAN_OUT, n, regular=True), "path", keep=SHOWN))
query("sort_key_len_180_rank", _regular_sql(180))(lambda spark, d: S.sort_tree(W.generate_tree(spark, 5, KEY_FAN_OUT, 180, regular=True), "rank", keep=SHOWN))


def _depth_sql(depth: int) -> str:
    names = {3: ["s"], 5: ["r", "n", "s"], 7: ["r", "n", "s", "y", "m"], 9: ["r", "n", "s", "y", "m", "d", "f"]}[depth]
    column = {"r": ("r_name", "region"), "n": ("n_name", "nation"), "s": ("s_suppkey", "supplier"), "y": ("year(l_shipdate)", "year"), "m": ("month(l_shipdate)", "month"), "d": ("day(l_shipdate)", "day"), "f": ("l_returnflag", "flag")}
    flat = ", ".join(f"{column[x][0]} as k{i}" for i, x in enumerate(names, 1))
    k = len(names)
    parts = [f"select 0 as depth, 'lines' as type, 'root' as label, {', '.join(f'(select any_value(k{i}) from b where false) as k{i}' for i in range(1, k + 1))}, null::bigint as a, null::bigint as c, null::bigint as e"]
    for i, x in enumerate(names, 1):
        cells = ", ".join(f"k{j}" if j <= i else "null" for j in range(1, k + 1))
        parts.append(f"select distinct {i}, '{column[x][1]}', k{i}::varchar, {cells}, null::bigint, null::bigint, null::bigint from b")
    parts.append(f"select {k + 1}, 'line', a::varchar || ':' || c::varchar || ':' || e::varchar, {', '.join(f'k{i}' for i in range(1, k + 1))}, a, c, e from b")
    order = ", ".join([f"k{i} nulls first" for i in range(1, k + 1)] + ["a nulls first", "c nulls first", "e nulls first"])
    base = f"b as (select {flat}, l_orderkey as a, l_linenumber as c, tie as e from li join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"
    return f"with {TIED}, {base}, n as ({' union all '.join(parts)}) select depth, type, label, row_number() over (order by {order}) - 1 as seq from n"


for _depth in (3, 5, 7, 9):
    query(f"sort_depth_{_depth}", _depth_sql(_depth))(lambda spark, d, n=_depth: S.sort_tree(W.depths(spark, d, n), "path", keep=SHOWN))

query("topk_tree_order", f"select * from ({SALES_SORTED}) where seq < 100")(lambda spark, d: shown(S.sort_tree(W.sales(spark, d), limit=100)))
query(
    "tie_positions_lineitem",
    f"with {TIED} select l_orderkey, l_linenumber, tie, l_partkey, l_suppkey from li",
)(lambda spark, d: S.tie_positions(load(spark, d, "lineitem"), ["l_orderkey", "l_linenumber"], W.TIE_ORDER).select("l_orderkey", "l_linenumber", "tie", "l_partkey", "l_suppkey"))
_MARKED = f"select depth, seq, case when seq = 0 then '' when depth > up then '/' when depth = up then '|' else repeat('^', up - depth) end as marker from (select *, lag(depth) over (order by seq) as up from ({SALES_SORTED}))"


def _marked(spark: SparkSession, d: str) -> DataFrame:
    """One run of the whole tree."""
    return R.encode_run(S.sort_tree(W.sales(spark, d), "path", keep=["depth"]), []).select("depth", "seq", "marker")


query("run_codec_markers", _MARKED)(_marked)


@query("run_codec_one_run", f"select seq, depth as depth_read from ({SALES_SORTED})")
def run_codec_one_run(spark: SparkSession, d: str) -> DataFrame:
    """Depths of one run of the whole tree, read from its markers alone."""
    return R.decode_run(_marked(spark, d), [], chunk=10_000).select("seq", "depth_read")


@query("run_codec_roundtrip", "select count(*) as wrong from (select 1 where false)")
def run_codec_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    """Depths read from the markers of every formed run; how many differ."""
    runs = R.form_runs(W.sales(spark, d), 4096)
    by = ["segment_id", "run_id"]
    return R.decode_run(R.encode_run(runs, by), by).where("depth <> depth_read").agg(F.count("*").alias("wrong"))


_SCRAMBLED = "({} * 48271) % 2147483647"


def _inversions(table: str, key: str, parent: str | None, ident: str) -> str:
    """Rows of a level whose key is less than that of the sibling before them in input order."""
    by = f"partition by {parent} " if parent else ""
    return f"(select count(*) from (select {key} as k, lag({key}) over ({by}order by {_SCRAMBLED.format(ident)}) as b from {table}) where b > k)"


_INVERSIONS = " + ".join(
    [
        _inversions("region", "r_name", None, "r_regionkey"),
        _inversions("nation", "n_name", "n_regionkey", "n_nationkey"),
        _inversions("customer", "c_custkey", "c_nationkey", "c_custkey"),
        _inversions("orders", "struct_pack(a := o_orderdate, b := o_orderkey)", "o_custkey", "o_orderkey"),
        _inversions("li", "struct_pack(a := l_linenumber, b := tie)", "l_orderkey", "(l_linenumber * 8 + tie)"),
    ]
)


@query("check_sorted_violations", f"with {TIED} select 0::bigint as sorted_violations, ({_INVERSIONS})::bigint as input_violations")
def check_sorted_violations(spark: SparkSession, d: str) -> DataFrame:
    """Siblings out of order: none in the sorted tree, and those of the input."""
    nodes = W.sales(spark, d)
    good = S.check_sorted(S.sort_tree(nodes, "path", keep=["parent_id", "keys"])).agg(F.count("*").alias("sorted_violations"))
    poor = S.check_sorted(nodes.withColumn("seq", F.col("pos"))).agg(F.count("*").alias("input_violations"))
    return good.join(F.broadcast(poor))


@query("same_tree_path_pack", f"with {TIED}, {SALES_ROWS} select count(*) as nodes, 0::bigint as differing from n")
def same_tree_path_pack(spark: SparkSession, d: str) -> DataFrame:
    """Two strategies' results compared place by place: nodes, and places that differ."""
    a, b = (S.sort_tree(W.sales(spark, d), s, keep=SHOWN) for s in ("path", "pack"))
    wrong = cost.tree_differences(a, b, SHOWN).agg(F.count("*").alias("differing"))
    return a.agg(F.count("*").alias("nodes")).join(F.broadcast(wrong))


@query("abs_key_prefix_descendants", "select c_custkey::varchar as label, count(distinct o_orderkey) + count(l_orderkey) as below from customer left join orders on o_custkey = c_custkey left join lineitem on l_orderkey = o_orderkey group by c_custkey")
def abs_key_prefix_descendants(spark: SparkSession, d: str) -> DataFrame:
    """Nodes below every customer, by key prefix alone."""
    nodes = W.sales(spark, d).where("depth >= 3")
    sums = nodes.groupBy(S.key_prefix("keys", 3).alias("abs_key")).agg((F.count("*") - 1).alias("below"))
    return nodes.where("depth = 3").join(sums, "abs_key").select("label", "below")


@query(
    "outcomes_log_tree",
    f"""with {TIED}, {SALES_ROWS}, f as (
      select count(*) as fan from region union all select count(*) from nation group by n_regionkey union all select count(*) from customer group by c_nationkey
      union all select count(*) from orders group by o_custkey union all select count(*) from lineitem group by l_orderkey)
    select round(sum(lgamma(fan + 1)), 3) as log_tree, round(lgamma((select count(*) from n) + 1), 3) as log_flat from f""",
)
def outcomes_log_tree(spark: SparkSession, d: str) -> DataFrame:
    nodes = W.sales(spark, d)
    n = nodes.count()
    return cost.log_outcomes_exact(nodes).select(F.round("log_outcomes", 3).alias("log_tree"), F.lit(round(cost.log_outcomes_flat(n), 3)).alias("log_flat"))


_MEMS = [3, 4, 8, 16, 64]


def _order_trees(spark: SparkSession, d: str) -> DataFrame:
    """Every customer with orders as a tree of pages of one node: itself, its orders, their lines."""
    lines = load(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("lines"))
    per_order = load(spark, d, "orders").select("o_custkey", "o_orderkey").join(lines, "o_orderkey", "left")
    return per_order.groupBy("o_custkey").agg((F.count("*") + F.coalesce(F.sum("lines"), F.lit(0)) + 1).alias("tree_pages"))


query(
    "io_model_grid",
    f"""with recursive t as (select o_custkey, (1 + count(*) + coalesce(sum(n), 0))::bigint as t from orders left join (select l_orderkey, count(*) as n from lineitem group by l_orderkey) on l_orderkey = o_orderkey group by o_custkey),
    g as (select d.t as tree_pages, m.m as mem_pages, greatest(1, (d.t + 2 * (m.m - 1) - 1) // (2 * (m.m - 1)))::bigint as runs from (select distinct t from t) d, (select unnest({_MEMS}::bigint[]) as m) m),
    w as (select tree_pages, mem_pages, runs, runs as cur, 0::bigint as levels from g
      union all select tree_pages, mem_pages, runs, ((cur + mem_pages - 2) // (mem_pages - 1))::bigint, levels + 1 from w where cur > 1),
    l as (select tree_pages, mem_pages, any_value(runs) as runs, max(levels) as levels from w group by tree_pages, mem_pages)
    select o_custkey, tree_pages, mem_pages, runs, levels, 1 + levels as passes, 2 * tree_pages * (1 + levels) as io from l join t on t.t = tree_pages""",
)(lambda spark, d: cost.io_costs(_order_trees(spark, d), _MEMS))


@query(
    "key_bytes_compression",
    """with b as (
      select 5 + 0 as own, 0 as up union all select 5 + 1 + length(r_name) + 2, 5 from region
      union all select 5 + 1 + length(n_name) + 2, 5 + 5 + 1 + length(r_name) + 2 from nation join region on n_regionkey = r_regionkey
      union all select 14, 10 + 16 + length(r_name) + length(n_name) - 5 from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey
      union all select 23, 10 + 16 + length(r_name) + length(n_name) - 5 + 14 from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey
      union all select 22, 10 + 16 + length(r_name) + length(n_name) - 5 + 14 + 23 from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)
    select sum(own + up)::bigint as full_bytes, sum(own)::bigint as local_bytes from b""",
)
def key_bytes_compression(spark: SparkSession, d: str) -> DataFrame:
    return R.key_bytes(W.sales(spark, d))


# --- runs --------------------------------------------------------------------

query("run_stats_sales")(lambda spark, d: R.run_stats(R.run_shape(W.sales(spark, d), 4096, segments=1)))


def _flat(spark: SparkSession, d: str) -> DataFrame:
    """Orders by price below one root, read in scrambled order: the flat case."""
    from .sources.tables import Level, from_tables, scrambled

    orders = load(spark, d, "orders").select("o_orderkey", F.col("o_totalprice").cast("decimal(18,2)").alias("price")).withColumn("cents", (F.col("price") * 100).cast("long"))
    return from_tables([Level("order", orders, [("cents", "long"), ("o_orderkey", "long")], ["o_orderkey"], scrambled(F.col("o_orderkey")), label=F.col("o_orderkey").cast("string"))], "orders")


_LOAD = 1024
_FILLED = f"""items as (select (row_number() over (order by {_SCRAMBLED.format('o_orderkey')}) - 1) // {_LOAD - 1} as run_id, (o_totalprice::decimal(18,2) * 100)::bigint as cents, o_orderkey from orders),
  stored as (select run_id, cents, o_orderkey from items union all select distinct run_id, null, null from items)"""


@query("run_stats_filled", f"with {_FILLED} select run_id::int as run_id, count(*) as nodes, 0::bigint as whole from stored group by run_id")
def run_stats_filled(spark: SparkSession, d: str) -> DataFrame:
    """Lengths of the runs when each memory load is sorted whole: the memory's size, the root in each."""
    return R.run_stats(R.form_runs(_flat(spark, d), _LOAD, policy="fill", segments=1)).select("run_id", "nodes", "whole")


@query(
    "merge_page_reads",
    f"""with {_FILLED},
    placed as (select run_id, row_number() over (partition by run_id order by cents nulls first, o_orderkey nulls first) - 1 as seq, row_number() over (order by cents nulls first, o_orderkey nulls first, run_id) - 1 as place from stored),
    pages as (select run_id, seq // 64 as page, max(place) as used_up from placed group by 1, 2),
    asked as (select a.used_up as hit, row_number() over (order by a.used_up) as nth from pages a join pages b on b.run_id = a.run_id and b.page = a.page + 1),
    gaps as (select hit - lag(hit) over (order by nth) as gap from asked)
    select (select count(*) from pages) as pages, (select count(*) from pages where page = 0) as first, (select count(*) from asked) as later, (select count(*) from gaps where gap < 32) as waits,
      coalesce((select max(c) from (select count(*) as c from asked group by hit // 32)), 0) as most_ahead""",
)
def merge_page_reads(spark: SparkSession, d: str) -> DataFrame:
    """Pages of 64 nodes that merging the filled runs reads, and how often one read ahead comes too late if a read takes 32 nodes of output."""
    return R.page_reads(stage(R.form_runs(_flat(spark, d), _LOAD, policy="fill", segments=1), "filled"), 64, 32)


_PARENTS = "(1 + (select count(distinct n_regionkey) from nation) + (select count(distinct c_nationkey) from customer) + (select count(distinct o_custkey) from orders) + (select count(distinct l_orderkey) from lineitem))"


@query("sibling_run_span", f"select 0::bigint as gaps, {_PARENTS} as parents")
def sibling_run_span(spark: SparkSession, d: str) -> DataFrame:
    """Runs that lack a node of a sibling group although runs before and after have one: none, for every parent."""
    spans = R.sibling_run_span(R.run_shape(W.sales(spark, d), 4096, segments=1))
    return spans.groupBy((F.col("last_run") - F.col("first_run") + 1 - F.col("runs")).cast("long").alias("gaps")).agg(F.count("*").alias("parents"))


query("whole_subtree_share")(lambda spark, d: R.whole_subtree_share(R.run_shape(W.sales(spark, d), 4096, segments=1)))


@query(
    "whole_subtrees_in_memory",
    f"""with {TIED}, b as (
      select r_regionkey as a1, null::bigint as a2, null::bigint as a3, null::bigint as a4, null::bigint as a5 from region
      union all select n_regionkey, n_nationkey, null, null, null from nation
      union all select n_regionkey, n_nationkey, c_custkey, null, null from customer join nation on c_nationkey = n_nationkey
      union all select n_regionkey, n_nationkey, c_custkey, o_orderkey, null from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey
      union all select n_regionkey, n_nationkey, c_custkey, o_orderkey, l_linenumber * 8 + tie from li join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey),
    p as (select {', '.join(f"{_SCRAMBLED.format(f'a{i}')} as p{i}" for i in range(1, 6))} from b),
    last as (select 1 + (p1 is not null)::int + (p2 is not null)::int + (p3 is not null)::int + (p4 is not null)::int + (p5 is not null)::int as levels from p order by {', '.join(f'p{i} desc nulls last' for i in range(1, 6))} limit 1)
    select 1 + count(*) as nodes, 1 + count(*) - (select levels from last) as whole from b""",
)
def whole_subtrees_in_memory(spark: SparkSession, d: str) -> DataFrame:
    """When memory holds the tree, all of it comes as whole subtrees but the path that is open at the end."""
    return R.run_shape(W.sales(spark, d), 1 << 30, segments=1).agg(F.count("*").alias("nodes"), F.sum(F.col("whole_subtree").cast("long")).alias("whole"))


@query("run_counters_sales", f"with {TIED}, {SALES_ROWS} select count(*) as arrived, 0::bigint as cross_cmp, true as within_memory, true as within_log from n")
def run_counters_sales(spark: SparkSession, d: str) -> DataFrame:
    """Comparisons of run formation: all among siblings, and at most a few times n log n in all."""
    c = R.run_counters(W.sales(spark, d), 4096).agg(*[F.sum(x).alias(x) for x in ("arrived", "seeds", "written", "sibling_cmp", "cross_cmp")], F.max("most_resident").alias("most"))
    n = F.col("written") + F.col("seeds")
    return c.select("arrived", "cross_cmp", (F.col("most") <= 4096).alias("within_memory"), ((F.col("sibling_cmp") > 0) & (F.col("sibling_cmp") <= 4 * n * F.log2(n + 1))).alias("within_log"))


query(
    "run_duplication",
    f"with {TIED}, {SALES_ROWS} select count(*) as nodes, 1::bigint as most_in_a_run from n",
)(lambda spark, d: R.duplication(stage(R.form_runs(W.sales(spark, d), 4096), "dup")).select("nodes", "most_in_a_run"))


MEMORIES = (64, 256, 1024, 4096, 16_384, 65_536, 262_144)


@query(
    "memory_sweep",
    f"with {TIED}, {SALES_ROWS}, m as (select unnest({list(MEMORIES)}) as mem_nodes) select mem_nodes::int as mem_nodes, greatest(2, mem_nodes // 16 - 1)::int as fan_in, (select count(*) from n) as nodes, true as no_more_runs_than_filling, true as levels_fall from m",
)
def memory_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Seven memory sizes: all nodes come out, runs are no more than memory loads, and merge levels fall as memory grows."""
    nodes = stage(W.sales(spark, d).select("keys", "doc_key"), "sweep")
    # one job: each size is formed by a task of its own, all from one exchange
    sizes = [R.run_shape(nodes, mem, segments=1).where("not seed").select(F.lit(mem).alias("mem"), "run_id", "node") for mem in MEMORIES]
    shapes = stage(reduce(DataFrame.unionByName, sizes), "sweep-runs")
    counted = {r["mem"]: r for r in shapes.groupBy("mem").agg(F.countDistinct("run_id").alias("runs"), F.countDistinct("node").alias("nodes")).collect()}
    found = []
    for mem in MEMORIES:
        r = counted[mem]
        fan_in = max(2, mem // 16 - 1)
        found.append((mem, fan_in, r["nodes"], r["runs"], cost.merge_levels(r["runs"], fan_in)))
    # a load that is sorted whole holds the memory less the open path
    rows = [(m, f, n, runs <= -(-n // (m - 6)) + 1, i == 0 or levels <= found[i - 1][4]) for i, (m, f, n, runs, levels) in enumerate(found)]
    return spark.createDataFrame(rows, "mem_nodes int, fan_in int, nodes long, no_more_runs_than_filling boolean, levels_fall boolean")


# --- archives ----------------------------------------------------------------


def archive_parts(spark: SparkSession, d: str, upto: int = W.VERSIONS) -> list[DataFrame]:
    """The archive in packed parts (W.sales_parts), in each of which versions 1 to upto were merged one after another; built once a session and input.

    One part is finished before the next begins, so the disk holds the archive and what
    one merge of one part needs. A generation is dropped when the next is there, unless a
    query was given it before.
    """
    kept = spark.__dict__.setdefault("_treelake_archives", {})
    if (d, upto) not in kept:
        start = max([t for path, t in kept if path == d and t < upto], default=0)
        given = kept.get((d, start))
        folder, parts = f"archive-v{upto}-{uuid.uuid4().hex}", []
        for part in W.sales_parts(spark, d, len(given) - 1 if given else None):
            archive = given[part.number] if given else None
            for t in range(start + 1, upto + 1):
                v = part.version(t)
                merged = A.merge_version(A.empty_archive(v) if archive is None else archive, v, t)
                before, archive = archive, stage(merged, f"{folder}/part-{part.number}-v{t}", "zstd", part.buckets)
                if before is not None and t > start + 1:
                    drop_staged(before)
            part.drop()
            parts.append(archive)
        kept[d, upto] = parts
    return kept[d, upto]


def sales_archive(spark: SparkSession, d: str, upto: int = W.VERSIONS) -> DataFrame:
    """Versions 1 to upto merged one after another, all parts in one table."""
    return A.unpacked(read_staged(archive_parts(spark, d, upto)))


def _present(versions: int = 10, orders: str = "true") -> str:
    """Nodes of each of the versions 1 to versions, below the orders that fit."""
    return f"""v as (select unnest(generate_series(1, {versions})) as v),
  vo as (select v, o_orderkey, o_custkey, o_orderstatus || case when o_orderkey % 13 between 1 and v then '+' else '' end as status from v join orders on o_orderdate < date '1995-01-01' + (240 * v)::int and o_orderkey % 11 <> v where {orders}),
  {TIED},
  p as (
    select distinct v, 0 as depth, 'sales' as type, 'root' as id, null::varchar as up, 'root' as label, null::varchar as value from vo
    union all select distinct v, 1, 'region', '1r:' || r_regionkey, 'root', r_name, null from vo join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey
    union all select distinct v, 2, 'nation', '2n:' || n_nationkey, '1r:' || n_regionkey, n_name, null from vo join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey
    union all select distinct v, 3, 'customer', '3c:' || o_custkey, '2n:' || c_nationkey, o_custkey::varchar, c_name from vo join customer on o_custkey = c_custkey
    union all select v, 4, 'order', '4o:' || o_orderkey, '3c:' || o_custkey, o_orderkey::varchar, status from vo
    union all select v, 5, 'lineitem', '5l:' || l_orderkey || ':' || l_linenumber || ':' || tie, '4o:' || o_orderkey, l_linenumber || ':' || tie, l_partkey::varchar from vo join li on l_orderkey = o_orderkey)"""


def _sets(versions: int = 10, orders: str = "true") -> str:
    """Sets of versions of each node with each content (sets) and of each node (whole)."""
    text = f"string_agg(a || '-' || case when b = {versions} then '' else b::varchar end, ',' order by a)"
    return f"""{_present(versions, orders)},
  isl as (select *, v - row_number() over (partition by id, value order by v) as grp from p),
  iv as (select id, value, min(v) as a, max(v) as b from isl group by id, value, grp),
  sets as (select id, value, {text} as eff from iv group by id, value),
  wisl as (select id, v, v - row_number() over (partition by id order by v) as grp from (select distinct id, v from p)),
  wiv as (select id, min(v) as a, max(v) as b from wisl group by id, grp),
  whole as (select id, {text} as eff from wiv group by id),
  nodes as (select distinct depth, type, id, up, label, value from p)"""


_EFF = "select depth, type, n.id as node_id, n.value, eff from nodes n join sets s on s.id = n.id and s.value is not distinct from n.value"


def _eff(archive: DataFrame) -> DataFrame:
    return archive.select("depth", "type", "node_id", "value", ts.ts_text(F.col("eff")).alias("eff"))


query("archive_ten_versions", f"with {_sets()} {_EFF}")(lambda spark, d: _eff(sales_archive(spark, d)))


@query(
    "archive_own_times",
    f"with {_sets()} select n.id as node_id, n.value, case when u.eff is null or s.eff <> u.eff then s.eff end as own from nodes n join sets s on s.id = n.id and s.value is not distinct from n.value left join whole u on u.id = n.up",
)
def archive_own_times(spark: SparkSession, d: str) -> DataFrame:
    """Each part against itself and the customers above it, one after another."""
    top, *parts = archive_parts(spark, d)
    own = lambda rows: stage(rows.select("node_id", "value", ts.ts_text(F.col("own")).alias("own")), "own-times", "zstd")
    return read_staged([own(A.own_times(top)), *[own(A.own_times(part, top)) for part in parts]])


for _v in (1, 5, 10):
    query(f"archive_retrieve_v{_v}", f"with {_present()} select depth, type, label, value, id as node_id from p where v = {_v}")(
        lambda spark, d, v=_v: A.retrieve(sales_archive(spark, d), v).select("depth", "type", "label", "value", "node_id")
    )


@query("archive_history_customer", f"with {_sets(10, 'o_custkey = 7')} {_EFF} where n.depth >= 3")
def archive_history_customer(spark: SparkSession, d: str) -> DataFrame:
    """Sets of one customer and all below it: a key range."""
    a = sales_archive(spark, d)
    key = a.where("node_id = '3c:7'").select("abs_key").first()
    return _eff(A.history(a, bytes(key[0]) if key else b"\xff"))


@query("archive_sizes", f"with {_present()} select count(distinct (id, coalesce(value, ''))) as archive_nodes, count(*) as snapshot_nodes from p")
def archive_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Nodes of the archive against those of keeping every version."""
    snapshots = B.snapshots_size([W.sales_version(spark, d, v) for v in range(1, W.VERSIONS + 1)])
    return sales_archive(spark, d).agg(F.count("*").alias("archive_nodes"), F.lit(snapshots).cast("long").alias("snapshot_nodes"))


@query("archive_scan", f"with {_sets(3)} {_EFF}")
def archive_scan(spark: SparkSession, d: str) -> DataFrame:
    """Versions 1 to 3 merged by a single scan of archive and version."""
    return _eff(A.build_archive({v: W.sales_version(spark, d, v) for v in (1, 2, 3)}, exec="scan"))


@query("archive_merge_unsorted", f"with {_sets()} {_EFF}")
def archive_merge_unsorted(spark: SparkSession, d: str) -> DataFrame:
    """Version 10 merged by a hash join, part by part."""
    before, done = archive_parts(spark, d, 9), []
    for part, archive in zip(W.sales_parts(spark, d, len(before) - 1), before, strict=True):
        done.append(stage(_eff(B.merge_version_unsorted(archive, part.version(10), 10)), "merged-unsorted", "zstd"))
        part.drop()
    return read_staged(done)


def _from_runs(spark: SparkSession, d: str, fuse: bool) -> DataFrame:
    runs = stage(R.form_runs(W.sales_version(spark, d, 10), 4096), "version-runs")
    return _eff(A.merge_runs_into(sales_archive(spark, d, 9), runs, 10, fuse))


query("archive_fused_merge", f"with {_sets()} {_EFF}")(lambda spark, d: _from_runs(spark, d, True))
query("archive_unfused_merge", f"with {_sets()} {_EFF}")(lambda spark, d: _from_runs(spark, d, False))


@query("archive_first_content", f"with {_sets(3)} select n.depth, n.type, n.id as node_id, min_by(n.value, n.v) as value, any_value(w.eff) as eff from p n join whole w on w.id = n.id group by n.depth, n.type, n.id")
def archive_first_content(spark: SparkSession, d: str) -> DataFrame:
    """Versions 1 to 3, a changed node keeping the content that was archived first."""
    return _eff(A.build_archive({v: W.sales_version(spark, d, v) for v in (1, 2, 3)}, frontier="keep"))


def _text_version(spark: SparkSession, d: str, v: int) -> DataFrame:
    docs = load(spark, d, "documents").where(F.col("doc_id") % 11 != v)
    text = F.when(F.col("doc_id") % 7 == v % 7, F.replace(F.col("text"), F.lit("e"), F.lit("E"))).otherwise(F.col("text"))
    return W.texts(spark, d, docs.select("doc_id", "lang", "source", text.alias("text")))


@query(
    "archive_frontier_keep",
    """with f as (select doc_id, (select min(x.v) from (select unnest([1, 2, 3]) as v) x where doc_id % 11 <> x.v) as v from documents),
    t as (select doc_id, string_split(case when doc_id % 7 = f.v % 7 then replace(text, 'e', 'E') else text end, chr(10)) as lines from documents join f using (doc_id) where f.v is not null)
    select '4l:' || doc_id || ':' || (i - 1) as node_id, lines[i] as value from (select doc_id, lines, unnest(generate_series(1, len(lines))) as i from t)""",
)
def archive_frontier_keep(spark: SparkSession, d: str) -> DataFrame:
    """Lines of every document, as the version that first brought it had them."""
    a = A.build_archive({v: _text_version(spark, d, v) for v in (1, 2, 3)}, frontier="keep", frontier_type="document")
    return a.where("type = 'line'").select("node_id", "value")


def _profiled(spark: SparkSession, d: str, v: int) -> DataFrame:
    """Version v down to orders, with an unkeyed profile below each customer."""
    nodes = W.sales_version(spark, d, v).where("depth <= 4")
    value = F.lower("c_mktsegment") if v % 2 else F.col("c_mktsegment")
    who = load(spark, d, "customer").select(F.concat(F.lit("3c:"), F.col("c_custkey").cast("string")).alias("node_id"), value.alias("segment"))
    from .functions.encode import unkeyed_key

    keys = F.concat("keys", F.array(unkeyed_key(F.lit(0))))
    profile = nodes.where("depth = 3").join(who, "node_id").select(
        F.concat(F.lit("p"), "node_id").alias("node_id"), F.col("node_id").alias("parent_id"), F.lit(4).alias("depth"), F.lit("profile").alias("type"), F.lit(None).cast("string").alias("label"),
        F.col("segment").alias("value"), "pos", keys.alias("keys"), F.concat("abs_key", unkeyed_key(F.lit(0))).alias("abs_key"), "doc_key",
    )
    return nodes.unionByName(profile)


def _profiles(spark: SparkSession, d: str, mode: str) -> DataFrame:
    a = A.build_archive({v: _profiled(spark, d, v) for v in (1, 2, 3)}, unkeyed=mode, unkeyed_types=["profile"])
    return a.where("type = 'profile'").select("node_id", "value", ts.ts_text(F.col("eff")).alias("eff"))


_PROFILE = """v as (select unnest([1, 2, 3]) as v), c as (select distinct v, o_custkey as k from v join orders on o_orderdate < date '1995-01-01' + (240 * v)::int and o_orderkey % 11 <> v),
  p as (select v, 'p3c:' || k as node_id, case when v % 2 = 1 then lower(c_mktsegment) else c_mktsegment end as value from c join customer on c_custkey = k)"""
query("archive_unkeyed_append", f"with {_PROFILE} select node_id, value, v || '-' || case when v = 3 then '' else v::varchar end as eff from p")(lambda spark, d: _profiles(spark, d, "append"))
query(
    "archive_unkeyed_by_value",
    f"with {_PROFILE}, g as (select *, v - row_number() over (partition by node_id, value order by v) as grp from p), i as (select node_id, value, min(v) as a, max(v) as b from g group by node_id, value, grp) select node_id, value, string_agg(a || '-' || case when b = 3 then '' else b::varchar end, ',' order by a) as eff from i group by node_id, value",
)(lambda spark, d: _profiles(spark, d, "by_value"))

_CHANGES = f"""{_present(5)}, a as (select * from p where v = 4), b as (select * from p where v = 5),
  changes as (select coalesce(a.type, b.type) as type, coalesce(a.label, b.label) as label, coalesce(a.id, b.id) as id, coalesce(a.up, b.up) as up, a.value as old_value, b.value as new_value,
      case when b.id is null then 'delete' when a.id is null then 'insert' else 'change' end as op
    from a full join b on a.id = b.id where a.id is null or b.id is null or a.value is distinct from b.value)"""
_DIFF = f"with {_CHANGES} select type, label, id as node_id, op, old_value, new_value from changes"


def _diff(spark: SparkSession, d: str, prune: int | None) -> DataFrame:
    a, b = W.sales_version(spark, d, 4), W.sales_version(spark, d, 5)
    ids = a.select("abs_key", "node_id").unionByName(b.select("abs_key", "node_id")).dropDuplicates(["abs_key"])
    return A.diff_versions(a, b, prune).join(ids, "abs_key").select("type", "label", "node_id", "op", "old_value", "new_value")


query("diff_v4_v5", _DIFF)(lambda spark, d: _diff(spark, d, 3))
query("diff_unpruned_v4_v5", _DIFF)(lambda spark, d: _diff(spark, d, None))


@query("diff_unsorted_v4_v5", _DIFF)
def diff_unsorted_v4_v5(spark: SparkSession, d: str) -> DataFrame:
    """The baseline in memory: both versions unsorted, in dictionaries, part by part."""
    return B.diff_in_parts(W.sales_version(spark, d, 4), W.sales_version(spark, d, 5))


query("archive_topmost_changes", f"with {_CHANGES} select op, type, count(*) as count from changes c where op = 'change' or not exists (select 1 from changes u where u.id = c.up and u.op = c.op) group by op, type")(
    lambda spark, d: A.topmost(A.diff_versions(W.sales_version(spark, d, 4), W.sales_version(spark, d, 5))).groupBy("op", "type").count()
)


@query(
    "key_subtree_saving",
    f"with {TIED}, {SALES_ROWS} select count(*) as nodes, count(*) + count(*) filter (depth > 0) as with_key_nodes from n",
)
def key_subtree_saving(spark: SparkSession, d: str) -> DataFrame:
    """Nodes of the tree with its keys as nodes, and of what is left of it when they are stored once."""
    spread = A.expand_keys(W.sales(spark, d))
    kept = A.compact_keys(spread, ["#key"]).agg(F.count("*").alias("nodes"))
    return kept.join(F.broadcast(spread.agg(F.count("*").alias("with_key_nodes"))))


# --- markup ------------------------------------------------------------------


@query("pages_dom_nodes")
def pages_dom_nodes(spark: SparkSession, d: str) -> DataFrame:
    """Nodes of every page, by type."""
    from .sources.markup import from_markup

    return from_markup(load(spark, d, "pages"), "page_id", "html").groupBy("type").agg(F.count("*").alias("nodes"), F.max("depth").alias("deepest"))


@query("pages_dom_round_trip", "select count(*) as pages, 0::bigint as changed from pages")
def pages_dom_round_trip(spark: SparkSession, d: str) -> DataFrame:
    """Repaired pages written out and parsed again: how many differ in any node."""
    from .sources.markup import from_markup, to_markup

    once = from_markup(load(spark, d, "pages"), "page_id", "html")
    again = from_markup(to_markup(once), "tree_id", "text")
    cols = ["tree_id", "path", "depth", "type", "value"]
    changed = once.select(*cols).exceptAll(again.select(*cols)).unionByName(again.select(*cols).exceptAll(once.select(*cols))).select("tree_id").distinct()
    return load(spark, d, "pages").agg(F.count("*").alias("pages")).join(F.broadcast(changed.agg(F.count("*").alias("changed"))))


@query("events_json_tree", "select '$/k' as path, count(*) as nodes from events")
def events_json_tree(spark: SparkSession, d: str) -> DataFrame:
    """Members of the events' JSON by path."""
    from .sources.markup import from_json_tree

    return from_json_tree(load(spark, d, "events"), "event_id", "props").where("depth = 1").groupBy("path").agg(F.count("*").alias("nodes"))


# --- tags, canonical texts --------------------------------------------------------


@query("tag_stream_round_trip", SALES_SORTED)
def tag_stream_round_trip(spark: SparkSession, d: str) -> DataFrame:
    """The sorted tree as one giant document's tags, cut into chunks and read back."""
    from .plans.staging import number_rows
    from .sources.markup import from_tag_stream, to_tags

    tags = to_tags(S.sort_tree(W.sales(spark, d), "path", keep=["depth", "type", "label", "value"]), [])
    numbered = number_rows(tags.drop("depth"), [F.col("seq"), F.col("nth")], name="tag", keep=["kind", "type", "label", "value"]).withColumnRenamed("tag", "seq")
    nodes = from_tag_stream(numbered, chunk_tags=20_000)
    return number_rows(nodes, [F.col("seq")], name="place", keep=SHOWN).select(*SHOWN, F.col("place").alias("seq"))


@query(
    "canonical_dialogues",
    """select conv_id::varchar as label, '0' || chr(1) || 'conversation' || chr(1) || conv_id || chr(1) || chr(2) || string_agg('1' || chr(1) || 'turn' || chr(1) || turn || chr(1) || coalesce(role, ''), chr(2) order by turn) as canonical
    from conversations group by conv_id""",
)
def canonical_dialogues(spark: SparkSession, d: str) -> DataFrame:
    """One text for each conversation's subtree."""
    from .operators.relational import canonical_text

    nodes = W.dialogues(spark, d)
    return canonical_text(nodes, 1).join(nodes.where("depth = 1").select("abs_key", "label"), "abs_key").select("label", "canonical")
