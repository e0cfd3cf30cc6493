"""Driver queries of the relational operators and functions around the tree methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import timeset as ts
from .operators import relational as O
from .plans import workloads as W
from .plans.staging import load
from .queries import SALES_ORDER, SALES_ROWS, TIED, query, sales_archive
from .streaming import events as E

_N = f"with {TIED}, {SALES_ROWS}"


def _tpch(spark: SparkSession, d: str, *names: str) -> list[DataFrame]:
    return [load(spark, d, n) for n in names]


# --- projection, filters, navigation ----------------------------------------

query("project_payload_vectors", "select vec_id, label, len(embedding) as dims from embeddings where label >= 5")(
    lambda spark, d: O.project(load(spark, d, "embeddings").where("label >= 5").withColumn("dims", F.size("embedding").cast("long")), ["vec_id", "label", "dims"])
)
query("filter_depth_type", f"{_N} select label, value from n where depth = 4 and type = 'order' and value = 'F'")(lambda spark, d: O.of_type(O.at_depth(W.sales(spark, d), 4), "order").where("value = 'F'").select("label", "value"))


@query("filter_key_range", f"{_N} select type, label from n where k1 = 'ASIA'")
def filter_key_range(spark: SparkSession, d: str) -> DataFrame:
    """All of one region: a range of keys from its own to the least key above."""
    from .functions.encode import local_key, upper_bound

    lo = F.concat(local_key([]), local_key([(F.lit("ASIA"), "string")]))
    return O.key_between(W.sales(spark, d), lo, upper_bound(lo)).select("type", "label")


@query("select_path_sales", f"{_N} select type, label from n where type in ('customer', 'lineitem')")
def select_path_sales(spark: SparkSession, d: str) -> DataFrame:
    """Two patterns of type paths: /sales/*/*/customer and /sales//lineitem."""
    nodes = W.sales(spark, d)
    path = F.array_join(F.slice(F.array(*[F.lit(x) for x in ("sales", "region", "nation", "customer", "order", "lineitem")]), F.lit(1), F.col("depth") + 1), "/")
    types = nodes.select("node_id", path.alias("path"))
    a = O.select_path(nodes, types, "/sales/*/*/customer")
    return a.unionByName(O.select_path(nodes, types, "/sales//lineitem")).select("type", "label")


query("children_of_nation", "select c_custkey::varchar as label from customer join nation on c_nationkey = n_nationkey where n_name = 'NATION_3'")(
    lambda spark, d: O.children(W.sales(spark, d), W.sales(spark, d).where("type = 'nation' and label = 'NATION_3'")).select("label")
)
query("siblings_of_order", "select o_orderkey::varchar as label from orders where o_custkey in (select o_custkey from orders where o_orderkey = 7) and o_orderkey <> 7")(
    lambda spark, d: O.siblings(W.sales(spark, d).where("depth = 4"), W.sales(spark, d).where("node_id = '4o:7'")).select("label")
)
query("parents_of_orders", "select distinct o_custkey::varchar as label from orders where o_orderstatus = 'P'")(lambda spark, d: O.parents(W.sales(spark, d), W.sales(spark, d).where("depth = 4 and value = 'P'")).select("label"))
query("descendants_of_nation", f"{_N} select type, label from n where k2 = 'NATION_3' and depth > 2")(lambda spark, d: O.descendants(W.sales(spark, d), W.sales(spark, d).where("type = 'nation' and label = 'NATION_3'")).select("type", "label"))
query("ancestors_of_order", "select distinct type, label from (select 'customer' as type, c_custkey::varchar as label from orders join customer on c_custkey = o_custkey where o_orderkey < 20 union all select 'nation', n_name from orders join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey where o_orderkey < 20 union all select 'region', r_name from orders join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey where o_orderkey < 20 union all select 'sales', 'root' from orders where o_orderkey < 20)")(
    lambda spark, d: O.ancestors(W.sales(spark, d), W.sales(spark, d).where("type = 'order' and cast(label as long) < 20")).select("type", "label")
)

# --- joins -------------------------------------------------------------------


def _orders_customers(spark: SparkSession, d: str, hint: str) -> DataFrame:
    o, c = _tpch(spark, d, "orders", "customer")
    return O.join_payload(o.select("o_orderkey", F.col("o_custkey").alias("k")), c.select(F.col("c_custkey").alias("k"), "c_name"), "k", hint=hint).select("o_orderkey", "c_name")


query("join_hash_orders_customer", "select o_orderkey, c_name from orders join customer on o_custkey = c_custkey")(lambda spark, d: _orders_customers(spark, d, "shuffle_hash"))
query("join_merge_orders_lineitem", "select o_orderkey, o_orderstatus, l_linenumber, l_partkey from orders join lineitem on o_orderkey = l_orderkey")(
    lambda spark, d: O.join_payload(load(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_linenumber", "l_partkey"), load(spark, d, "orders").select("o_orderkey", "o_orderstatus"), "o_orderkey", hint="merge")
)
query("join_broadcast_nation_region", "select n_name, r_name from nation join region on n_regionkey = r_regionkey")(
    lambda spark, d: O.join_payload(load(spark, d, "nation").select("n_name", F.col("n_regionkey").alias("k")), load(spark, d, "region").select("r_name", F.col("r_regionkey").alias("k")), "k", hint="broadcast").select("n_name", "r_name")
)
_BANDS = [("low", 0.0, 1000.0), ("middle", 1000.0, 1500.0), ("high", 1500.0, 1e9)]
query("join_theta_price_band", "select p_partkey, band from part join (values ('low', 0.0, 1000.0), ('middle', 1000.0, 1500.0), ('high', 1500.0, 1e9)) b(band, lo, hi) on p_retailprice >= lo and p_retailprice < hi")(
    lambda spark, d: O.match_rules(load(spark, d, "part"), spark.createDataFrame(_BANDS, "band string, lo double, hi double"), (F.col("p_retailprice") >= F.col("lo")) & (F.col("p_retailprice") < F.col("hi"))).select("p_partkey", "band")
)
query("join_left_childless_orders", "select o_orderkey, count(l_orderkey) as lines from orders left join lineitem on o_orderkey = l_orderkey group by o_orderkey")(
    lambda spark, d: load(spark, d, "orders").select("o_orderkey").join(load(spark, d, "lineitem").select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("lines"))
)
query("join_full_customers_suppliers", "select n_nationkey, count(distinct c_custkey) as customers, count(distinct s_suppkey) as suppliers from nation left join customer on c_nationkey = n_nationkey left join supplier on s_nationkey = n_nationkey group by n_nationkey")(
    lambda spark, d: load(spark, d, "nation").select("n_nationkey")
    .join(load(spark, d, "customer").groupBy(F.col("c_nationkey").alias("n_nationkey")).agg(F.count("*").alias("customers")).join(load(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("n_nationkey")).agg(F.count("*").alias("suppliers")), "n_nationkey", "full_outer"), "n_nationkey", "left")
    .select("n_nationkey", F.coalesce("customers", F.lit(0)).alias("customers"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"))
)
_V = "select o_orderkey from orders where o_orderdate < date '1995-01-01' + {days} and o_orderkey % 11 <> {v}"
query("semi_both_versions", f"{_V.format(days=960, v=4)} intersect {_V.format(days=1200, v=5)}")(lambda spark, d: O.present_in(W.version_orders(spark, d, 4), W.version_orders(spark, d, 5), "o_orderkey").select("o_orderkey"))
query("anti_removed_orders", f"{_V.format(days=960, v=4)} except {_V.format(days=1200, v=5)}")(lambda spark, d: O.missing_in(W.version_orders(spark, d, 4), W.version_orders(spark, d, 5), "o_orderkey").select("o_orderkey"))
query("interval_alive_orders", "select v.v as v, count(*) as orders from (select unnest(generate_series(1, 10)) as v) v join orders on o_orderdate < date '1995-01-01' + (240 * v.v)::int and o_orderkey % 11 <> v.v group by v.v")(
    lambda spark, d: O.alive_at(sales_archive(spark, d).where("type = 'order'"), spark.range(1, 11).select(F.col("id").alias("v"))).groupBy("v").agg(F.count("*").alias("orders"))
)


@query("as_of_version", "select event_id, user_id, (select max(v) from (select unnest(generate_series(1, 10)) as v) x where timestamp '2024-01-01' + to_days((3 * (v - 1))::int) <= ts) as v from events")
def as_of_version(spark: SparkSession, d: str) -> DataFrame:
    """The version that was current when each event happened (a new one every three days), for every user."""
    facts = load(spark, d, "events").select("event_id", "user_id", "ts")
    start = F.lit("2024-01-01").cast("timestamp_ntz") if dict(facts.dtypes)["ts"] == "timestamp_ntz" else F.lit("2024-01-01").cast("timestamp")
    when = start + F.make_dt_interval((F.col("id") - 1).cast("int") * 3)
    versions = facts.select("user_id").distinct().join(F.broadcast(spark.range(1, 11).select(F.col("id"), when.alias("ts"))))
    return O.as_of(facts, versions.select("user_id", "ts", F.col("id").alias("v")), "ts", "v", ["user_id"]).select("event_id", "user_id", "v")


# --- aggregation -------------------------------------------------------------

query("subtree_sizes", f"{_N} select k1 as label, count(*) as nodes, max(depth) as deepest from n where depth >= 1 group by k1")(
    lambda spark, d: O.subtree_agg(W.sales(spark, d), 1, label=F.min_by("label", "depth"), nodes=F.count("*"), deepest=F.max("depth")).select("label", "nodes", "deepest")
)
_SUM = "select r_name, n_name, c_custkey::varchar as c_custkey, count(*) as lines, sum(l_quantity::decimal(18,2))::double as quantity, grouping_id(r_name, n_name, c_custkey) as level_id from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name, c_custkey)"


def _lines(spark: SparkSession, d: str) -> DataFrame:
    region, nation, customer, orders, line = _tpch(spark, d, "region", "nation", "customer", "orders", "lineitem")
    nation = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))


query("subtree_totals_rollup", _SUM)(lambda spark, d: O.totals_by_level(_lines(spark, d), ["r_name", "n_name", "c_custkey"], lines=F.count("*"), quantity=F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double")).withColumn("c_custkey", F.col("c_custkey").cast("string")))
query("cube_flag_status", "select l_returnflag, l_linestatus, count(*) as n, grouping_id(l_returnflag, l_linestatus) as gid from lineitem group by cube (l_returnflag, l_linestatus)")(
    lambda spark, d: load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("gid"))
)
_GS = "select p_brand, p_size::varchar as p_size, count(*) as n from part group by grouping sets ((p_brand), (p_size), ())"


@query("grouping_sets_catalog", _GS)
def grouping_sets_catalog(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql(_GS.replace("::varchar as p_size", "").replace("from part", "from {part}"), part=load(spark, d, "part")).withColumn("p_size", F.col("p_size").cast("string"))


query("distinct_keys_per_level", "select 1 as depth, count(distinct p_brand) as keys from part union all select 2, count(distinct (p_brand, p_type)) from part union all select 3, count(distinct (p_brand, p_type, p_size)) from part union all select 4, count(*) from part")(
    lambda spark, d: W.catalog(spark, d).where("depth > 0").groupBy("depth").agg(F.countDistinct("abs_key").alias("keys"))
)


@query(
    "approx_keys_supply",
    """with n as (select 0 as depth, 1 as keys union all select 1, count(*) from region union all select 2, count(*) from nation
      union all select 3, (select count(*) from customer) + (select count(*) from supplier) union all select 4, count(*) from (select distinct l_suppkey, l_partkey from lineitem))
    select depth::int as depth, keys::bigint as keys, true as within_tolerance from n""",
)
def approx_keys_supply(spark: SparkSession, d: str) -> DataFrame:
    """Exact numbers of keys by level, and whether the approximate ones are within three times their standard error."""
    nodes = W.supply(spark, d)
    exact = nodes.groupBy("depth").agg(F.countDistinct("abs_key").alias("exact"))
    off = F.abs(F.col("keys") - F.col("exact"))
    return O.approx_keys(nodes).join(exact, "depth").select("depth", F.col("exact").alias("keys"), (off <= 0.06 * F.col("exact")).alias("within_tolerance"))


@query(
    "sample_bounds_sales",
    f"{_N}, o as (select type, label, row_number() over (order by {SALES_ORDER}) - 1 as place, count(*) over () as total from n), c as (select unnest(generate_series(1, 7)) as part) select part::int as part, type, label from c join o on place = ceil(total * part / 8.0)",
)
def sample_bounds_sales(spark: SparkSession, d: str) -> DataFrame:
    """The nodes at the boundaries of eight equal parts (the sample being all rows)."""
    nodes = W.sales(spark, d)
    bounds = spark.createDataFrame([(i + 1, b) for i, b in enumerate(O.sample_bounds(nodes, 8, fraction=1.0))], "part int, abs_key binary")
    return nodes.join(F.broadcast(bounds), "abs_key").select("part", "type", "label")


query("pack_dialogue_turns", "select conv_id::varchar as label, string_agg(coalesce(role, ''), ',' order by turn) as roles from conversations group by conv_id")(
    lambda spark, d: W.dialogues(spark, d).where("depth = 1").select("node_id", "label").join(O.pack_children(W.dialogues(spark, d).where("depth = 2")).withColumnRenamed("parent_id", "node_id"), "node_id").select("label", F.array_join("children", ",", "").alias("roles"))
)
query("first_last_child", "select o_custkey::varchar as parent, arg_min(o_orderkey, (o_orderdate, o_orderkey))::varchar as first_child, arg_max(o_orderkey, (o_orderdate, o_orderkey))::varchar as last_child, count(*) as children from orders group by o_custkey")(
    lambda spark, d: O.first_and_last_children(O.at_depth(W.sales(spark, d), 4)).select(F.expr("substring(parent_id, 4)").alias("parent"), "first_child", "last_child", "children")
)

# --- windows -----------------------------------------------------------------

_BY = "partition by c_nationkey order by c_mktsegment"
query("sibling_rank", f"select c_custkey, rank() over ({_BY})::int as rk, dense_rank() over ({_BY})::int as dr, row_number() over ({_BY}, c_custkey)::int as rn, ntile(4) over ({_BY}, c_custkey)::int as quarter, round(percent_rank() over ({_BY}), 6) as pr from customer")(
    lambda spark, d: load(spark, d, "customer").select(
        "c_custkey", *[f.over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias(n) for n, f in (("rk", F.rank()), ("dr", F.dense_rank()))],
        *[f.over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment", "c_custkey")).alias(n) for n, f in (("rn", F.row_number()), ("quarter", F.ntile(4)))],
        F.round(F.percent_rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")), 6).alias("pr"),
    )
)
_UW = "partition by user_id order by ts, event_id"
query("event_gaps", f"select event_id, lag(event_id) over ({_UW})::varchar as before, lead(event_id) over ({_UW})::varchar as after, first_value(event_id) over ({_UW})::varchar as first_id, nth_value(event_id, 2) over ({_UW} rows between unbounded preceding and unbounded following)::varchar as second_id, last_value(event_id) over ({_UW} rows between unbounded preceding and unbounded following)::varchar as last_id from events")(
    lambda spark, d: load(spark, d, "events").select(
        "event_id", F.lag("event_id").over(_w()).cast("string").alias("before"), F.lead("event_id").over(_w()).cast("string").alias("after"), F.first("event_id").over(_w()).cast("string").alias("first_id"), F.nth_value("event_id", 2).over(_all()).cast("string").alias("second_id"), F.last("event_id").over(_all()).cast("string").alias("last_id")
    )
)


def _w():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def _all():
    return _w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


query("running_total_orders", "select o_orderkey, sum(o_totalprice::decimal(18,2)) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding)::double as total from orders")(
    lambda spark, d: load(spark, d, "orders").select("o_orderkey", F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).cast("double").alias("total"))
)
query("range_frame_30d", "select o_orderkey, count(*) over (partition by o_custkey order by epoch(o_orderdate)::bigint range between 2592000 preceding and current row) as recent from orders")(
    lambda spark, d: load(spark, d, "orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy((F.unix_micros(F.col("o_orderdate").cast("timestamp")) / 1_000_000).cast("long")).rangeBetween(-2_592_000, 0)).alias("recent"))
)
query("topk_children_per_parent", f"{_N} select label, value, rank from (select *, row_number() over (partition by k1, k2, k3 order by {SALES_ORDER})::int as rank from n where depth = 4) where rank <= 3")(
    lambda spark, d: O.top_children(W.sales(spark, d).where("depth = 4"), 3).select("label", "value", "rank")
)

# --- sets, pivots, generators, recursion, sub-queries ------------------------

query("union_levels", f"{_N} select type, count(*) as nodes from n where depth in (1, 3, 5) group by type")(
    lambda spark, d: O.union_all([O.at_depth(W.sales(spark, d), k) for k in (1, 3, 5)]).groupBy("type").agg(F.count("*").alias("nodes"))
)
query("intersect_versions", f"{_V.format(days=240, v=1)} intersect {_V.format(days=480, v=2)}")(lambda spark, d: W.version_orders(spark, d, 1).select("o_orderkey").intersect(W.version_orders(spark, d, 2).select("o_orderkey")))
query("except_all_lines", "select l_orderkey, l_linenumber from lineitem except all select l_orderkey, l_linenumber from lineitem where l_returnflag = 'R'")(
    lambda spark, d: load(spark, d, "lineitem").select("l_orderkey", "l_linenumber").exceptAll(load(spark, d, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_linenumber"))
)
query("intersect_all_lines", "select l_orderkey, l_linenumber from lineitem where l_linestatus = 'O' intersect all select l_orderkey, l_linenumber from lineitem where l_returnflag = 'N'")(
    lambda spark, d: load(spark, d, "lineitem").where("l_linestatus = 'O'").select("l_orderkey", "l_linenumber").intersectAll(load(spark, d, "lineitem").where("l_returnflag = 'N'").select("l_orderkey", "l_linenumber"))
)
_PV = ", ".join(f"count(*) filter (v = {v}) as v{v}" for v in range(1, 11))
query("version_presence_pivot", f"with p as (select type, x.v as v from (select unnest(generate_series(1, 10)) as v) x join (select 'order' as type, o_orderkey, o_orderdate from orders) o on o_orderdate < date '1995-01-01' + (240 * x.v)::int and o_orderkey % 11 <> x.v) select type, {_PV} from p group by type")(
    lambda spark, d: sales_archive(spark, d).where("type = 'order'").select("type", F.explode(ts.ts_versions(F.col("eff"), F.lit(10))).alias("v")).groupBy("type").pivot("v", list(range(1, 11))).count().toDF("type", *[f"v{v}" for v in range(1, 11)])
)
query("unpivot_part_numbers", "select p_partkey, 'p_size' as name, p_size::double as x from part union all select p_partkey, 'p_retailprice', p_retailprice from part")(
    lambda spark, d: load(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("p_size"), "p_retailprice").unpivot("p_partkey", ["p_size", "p_retailprice"], "name", "x")
)
query("texts_posexplode", "select doc_id, (generate_subscripts(string_split(text, chr(10)), 1) - 1)::int as line_no, unnest(string_split(text, chr(10))) as line from documents")(
    lambda spark, d: load(spark, d, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
)
query("recursive_depths", f"{_N} select depth, count(*) as nodes from n where depth <= 3 group by depth")(lambda spark, d: O.walk(spark, W.sales(spark, d)).where("depth <= 3").groupBy("depth").agg(F.count("*").alias("nodes")))
query("recursive_depths_all", f"{_N} select depth, count(*) as nodes from n group by depth")(lambda spark, d: O.walk(spark, W.sales(spark, d)).groupBy("depth").agg(F.count("*").alias("nodes")))
query("subquery_above_sibling_mean", "select o_orderkey from orders o where o_totalprice::decimal(18,2) > (select avg(o_totalprice::decimal(18,2)::double) from orders i where i.o_custkey = o.o_custkey)")(
    lambda spark, d: spark.sql("select o_orderkey from {o} o where cast(o_totalprice as decimal(18,2)) > (select avg(cast(cast(o_totalprice as decimal(18,2)) as double)) from {o} i where i.o_custkey = o.o_custkey)", o=load(spark, d, "orders"))
)
query("subquery_exists_in", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_orderstatus = 'P') and c_nationkey in (select n_nationkey from nation where n_regionkey = 1)")(
    lambda spark, d: spark.sql("select c_custkey from {c} where exists (select 1 from {o} where o_custkey = c_custkey and o_orderstatus = 'P') and c_nationkey in (select n_nationkey from {n} where n_regionkey = 1)", c=load(spark, d, "customer"), o=load(spark, d, "orders"), n=load(spark, d, "nation"))
)

# --- functions ---------------------------------------------------------------

query("fn_strings_urls", "select page_id, regexp_extract(url, '^[^:]*://([^/?#]*)', 1) as host, array_to_string(list_reverse(string_split(regexp_extract(url, '^[^:]*://([^/?#]*)', 1), '.')), '.') as reversed, regexp_extract(url, '\\?([^#]*)', 1) as query from pages")(
    lambda spark, d: load(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.array_join(F.reverse(F.split(F.parse_url("url", F.lit("HOST")), r"\.")), ".").alias("reversed"), F.coalesce(F.parse_url("url", F.lit("QUERY")), F.lit("")).alias("query"))
)
query("fn_dates_levels", "select event_id, ts::date::varchar as day, hour(ts)::int as h, date_trunc('month', ts)::date::varchar as month, (ts::date + 7)::varchar as week_on from events")(
    lambda spark, d: load(spark, d, "events").select("event_id", F.to_date("ts").cast("string").alias("day"), F.hour("ts").alias("h"), F.trunc("ts", "month").cast("string").alias("month"), F.date_add(F.to_date("ts"), 7).cast("string").alias("week_on"))
)
query("fn_math_logs", "select p_partkey, round(ln(p_retailprice), 6) as ln_price, ceil(p_retailprice / 100)::bigint as hundreds, (p_partkey % 7)::bigint as m, (1 << (p_size % 20))::bigint as shifted from part")(
    lambda spark, d: load(spark, d, "part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("ln_price"), F.ceil(F.col("p_retailprice") / 100).cast("long").alias("hundreds"), F.pmod("p_partkey", F.lit(7)).alias("m"), F.expr("shiftleft(1L, p_size % 20)").alias("shifted"))
)
query("fn_arrays_paths", "select page_id, string_split(url, '/')[3] as host, array_to_string(string_split(url, '/')[4:], '>') as rest, len(string_split(url, '/'))::int as steps, array_to_string(list_transform(string_split(url, '/'), lambda x: length(x)::varchar), ',') as sizes from pages")(
    lambda spark, d: load(spark, d, "pages").select("page_id", F.element_at(F.split("url", "/"), 3).alias("host"), F.array_join(F.slice(F.split("url", "/"), F.lit(4), F.size(F.split("url", "/"))), ">").alias("rest"), F.size(F.split("url", "/")).alias("steps"), F.array_join(F.transform(F.split("url", "/"), lambda x: F.length(x).cast("string")), ",").alias("sizes"))
)
query("fn_maps_attrs", "select p_partkey, p_brand as brand, 2::int as n from part")(
    lambda spark, d: load(spark, d, "part").select("p_partkey", F.map_from_entries(F.array(F.struct(F.lit("brand").alias("k"), F.col("p_brand").alias("v")), F.struct(F.lit("type").alias("k"), F.col("p_type").alias("v")))).alias("attrs")).select("p_partkey", F.col("attrs")["brand"].alias("brand"), F.size("attrs").alias("n"))
)
query("fn_json_props", "select event_id, json_extract(props, '$.k')::int as k from events")(lambda spark, d: load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
query("fn_json_variant", "select event_id, json_extract(props, '$.k')::int as k from events")(lambda spark, d: load(spark, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")))


@query(
    "fn_timesets",
    """with p as (select distinct o_custkey as k, month(o_orderdate) as v, o_orderstatus as s from orders where o_orderstatus in ('F', 'O')),
    sets as (select 'a' as w, k, v from p where s = 'F' union all select distinct 'u', k, v from p
      union all select 'm', k, v from p where s = 'F' and not exists (select 1 from p q where q.k is not distinct from p.k and q.v = p.v and q.s = 'O')),
    isl as (select *, v - row_number() over (partition by w, k order by v) as g from sets),
    iv as (select w, k, min(v) as a, max(v) as b from isl group by w, k, g),
    t as (select w, k, string_agg(a || '-' || case when b = 12 then '' else b::varchar end, ',' order by a) as x, sum(b - a + 1) as n from iv group by w, k)
    select c.k as o_custkey, coalesce(max(x) filter (w = 'a'), '') as a, coalesce(max(x) filter (w = 'u'), '') as u, coalesce(max(x) filter (w = 'm'), '') as m, coalesce(max(n) filter (w = 'a'), 0)::int as n
    from (select distinct o_custkey as k from orders) c left join t on t.k is not distinct from c.k group by c.k""",
)
def fn_timesets(spark: SparkSession, d: str) -> DataFrame:
    """Every customer's months (as versions 1 to 12) with orders of status F, with F or O, and with F but not O."""
    month = lambda s: F.collect_set(F.when(F.col("o_orderstatus") == s, F.month("o_orderdate")))
    sets = load(spark, d, "orders").groupBy("o_custkey").agg(month("F").alias("x"), month("O").alias("y"))
    x, now = ts.ts_of(F.col("x"), F.lit(12)), F.lit(12)
    y = ts.ts_of(F.col("y"), now)
    return sets.select("o_custkey", ts.ts_text(x).alias("a"), ts.ts_text(ts.ts_union(x, y, now)).alias("u"), ts.ts_text(ts.ts_minus(x, y, now)).alias("m"), ts.ts_len(x, now).alias("n"))


# --- event trees -------------------------------------------------------------

query("events_hourly_tree", "select user_id, date_trunc('hour', ts) as hour_start, count(*) as events from events group by user_id, date_trunc('hour', ts)")(lambda spark, d: E.hourly(load(spark, d, "events")))
query(
    "events_sliding_tree",
    "select user_id, h as start, count(*) as events from events, (select unnest([0, 1]) as back) b, lateral (select date_trunc('hour', ts) - to_hours(back::int) as h) group by user_id, h",
)(lambda spark, d: E.sliding(load(spark, d, "events")))
query(
    "events_sessions_tree",
    """with g as (select *, case when ts < lag(ts) over (partition by user_id order by ts) + interval 30 minutes then 0 else 1 end as fresh from events),
    s as (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as sid from g)
    select user_id, min(ts) as start, max(ts) + interval 30 minutes as stop, count(*) as events from s group by user_id, sid""",
)(lambda spark, d: E.sessions(load(spark, d, "events")))

