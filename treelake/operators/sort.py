"""Sorting trees: several plans for one preorder numbering.

path   range exchange on the whole absolute key
rank   local keys become 8-byte places among all siblings; the exchange carries their paths
pack   range exchange on the prefixes of the widest subtrees within a budget, so that none
       of them is split; the rest is ordered inside the partition
local  recursive sort on the driver, for small trees: the yardstick of the tests
The sorters by runs and by stacks are in runs and baselines.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.encode import enc_int
from ..plans.staging import number_rows, settle, stage

#: Most nodes of a subtree that pack keeps in one piece.
PACK_ROWS = 500_000
#: Large subtrees whose prefixes are broadcast; beyond that they are joined by a shuffle.
MAX_BROADCAST = 100_000
RUN_COLUMNS = {"depth", "node_id", "parent_id", "type", "label", "value", "keys", "abs_key"}


def key_prefix(keys: str | Column, depth: int | Column) -> Column:
    """Absolute key of the ancestor at a depth (of the node itself where it is not as deep)."""
    keys = F.col(keys) if isinstance(keys, str) else keys
    if isinstance(depth, int):
        return F.concat(*[F.coalesce(F.get(keys, F.lit(i)), F.unhex(F.lit(""))) for i in range(depth + 1)])
    return F.aggregate(F.slice(keys, F.lit(1), depth + 1), F.unhex(F.lit("")), lambda a, k: F.concat(a, k))


def large_subtrees(nodes: DataFrame, pack_rows: int | None = None) -> tuple[DataFrame | None, int]:
    """Prefixes (depth, prefix) of the subtrees of more than pack_rows nodes, staged, and their greatest depth; None and -1: none.

    One aggregation of the keys a level, from the root down to the first level without a
    large subtree; the counts meet on the map side. Without a budget it is PACK_ROWS, or less
    where the tree would fall into fewer pieces than four times the shuffle partitions.
    """
    found, depth = None, 0
    while True:
        counts = nodes.where(F.size("keys") > depth).groupBy(key_prefix("keys", depth).alias("prefix")).agg(F.count("*").alias("size"))
        if pack_rows is None:
            whole = counts.agg(F.max("size")).first()[0] or 0
            pack_rows = max(1, min(PACK_ROWS, whole // (4 * int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")))))
        large = stage(counts.where(F.col("size") > pack_rows).select(F.lit(depth).alias("depth"), "prefix"), "large-subtrees")
        if large.isEmpty():
            return found, depth - 1
        found = large if found is None else found.unionByName(large)
        depth += 1


def cut_prefix(nodes: DataFrame, pack_rows: int | None = None, name: str = "cut__") -> DataFrame:
    """nodes with the prefix of the widest subtree within the budget that they lie in; an ancestor of such subtrees has its own key."""
    large, deepest = large_subtrees(nodes, pack_rows)
    small = large is not None and large.count() <= MAX_BROADCAST
    rows = nodes.withColumns({"open__": F.lit(True), name: key_prefix("keys", 0)})
    for d in range(deepest + 1):
        mine = large.where(F.col("depth") == d).select(F.col("prefix").alias("at__"), F.lit(True).alias("more__"))
        rows = rows.withColumn("at__", F.when(F.col("open__") & (F.size("keys") > d), F.col(name)))
        rows = rows.join(F.broadcast(mine) if small else mine, "at__", "left").withColumn("open__", F.coalesce("more__", F.lit(False)))
        rows = rows.withColumn(name, F.when(F.col("open__"), key_prefix("keys", d + 1)).otherwise(F.col(name))).drop("at__", "more__")
    return rows.drop("open__")


def sibling_ranks(nodes: DataFrame, name: str = "rank") -> DataFrame:
    """Place (from 0) of each node among its siblings: its place among all nodes by parent and key, less that of its parent's first child.

    No window: the children of one parent may lie in many partitions.
    """
    thin = nodes.select("node_id", "parent_id", F.element_at("keys", -1).alias("key"))
    placed = number_rows(thin, [F.col("parent_id"), F.col("key"), F.col("node_id")], name="place__", keep=["node_id", "parent_id"])
    first = placed.groupBy("parent_id").agg(F.min("place__").alias("first__"))
    found = placed.join(first, placed["parent_id"].eqNullSafe(first["parent_id"])).select("node_id", (F.col("place__") - F.col("first__")).alias(name))
    return nodes.join(found, "node_id")


def rank_paths(nodes: DataFrame) -> DataFrame:
    """nodes with rank_path: 8 bytes a level; thin joins, level by level, on ids.

    The rank of a node is its place among all nodes by parent and key, which orders
    siblings as their keys do; it need not begin at 0.
    """
    thin = nodes.select("node_id", "parent_id", "depth", F.element_at("keys", -1).alias("key"))
    ranked = number_rows(thin, [F.col("parent_id"), F.col("key"), F.col("node_id")], name="rank", keep=["node_id", "parent_id", "depth"])
    deepest = ranked.agg(F.max("depth")).first()[0] or 0
    level = ranked.where("depth = 0").select("node_id", enc_int(F.col("rank")).alias("rank_path"))
    done = level
    for d in range(1, deepest + 1):
        above = level.select(F.col("node_id").alias("parent_id"), F.col("rank_path").alias("up"))
        level = ranked.where(F.col("depth") == d).join(above, "parent_id").select("node_id", F.concat("up", enc_int(F.col("rank"))).alias("rank_path"))
        if d < deepest:
            level = stage(level, "rank-level")  # each level is joined once, not again below every deeper one
        done = done.unionByName(level)
    return nodes.join(done, "node_id")


def choose_strategy(nodes: DataFrame) -> str:
    """path for short keys, rank for long keys in shallow trees, else pack: from one aggregate."""
    key, depth = nodes.agg(F.avg(F.length("abs_key")), F.max("depth")).first()
    if (key or 0) <= 64:
        return "path"
    return "rank" if (depth or 0) <= 12 else "pack"


def sort_tree(nodes: DataFrame, strategy: str = "auto", limit: int | None = None, keep: list[str] | None = None, payload: str = "inline", pack_rows: int | None = None) -> DataFrame:
    """nodes with seq, their place in preorder.

    limit keeps the first rows of that order alone. keep names the columns that come out
    (and are carried through the sort); by default all but doc_key. payload "side" sorts
    ids and keys alone and joins the other columns afterwards: for wide payloads.
    """
    if payload not in ("inline", "side"):
        raise ValueError(payload)
    if limit is not None:
        top = nodes.orderBy("abs_key").limit(limit)
        return top.withColumn("seq", (F.row_number().over(Window.orderBy("abs_key")) - 1).cast("long"))
    keep = keep or [c for c in nodes.columns if c != "doc_key"]  # input order is of no use behind the sort
    if payload == "side":
        thin = nodes.select("node_id", "parent_id", "depth", "keys", "abs_key")
        return sort_tree(thin, strategy, keep=["node_id"], pack_rows=pack_rows).join(nodes.select(*{"node_id": 0, **dict.fromkeys(keep)}), "node_id").select(*keep, "seq")
    if strategy in ("auto", "rank", "pack"):
        nodes = settle(nodes.select(*{**dict.fromkeys(keep), **dict.fromkeys(["node_id", "parent_id", "depth", "keys", "abs_key"])}), "tree")
    if strategy == "auto":
        strategy = choose_strategy(nodes)
    if strategy == "path":
        return number_rows(nodes.select(*dict.fromkeys([*keep, "abs_key"])), [F.col("abs_key")], keep=keep)
    if strategy == "rank":
        return number_rows(rank_paths(nodes), [F.col("rank_path")], keep=keep)
    if strategy == "pack":
        # marking the cuts is cheaper than staging the tree once more
        return number_rows(cut_prefix(nodes, pack_rows), [F.col("cut__"), F.col("abs_key")], [F.col("cut__")], keep=keep, settled=True)
    if strategy == "runs":
        from .runs import run_sort

        return run_sort(nodes)[0].select(*keep, "seq") if set(keep) <= RUN_COLUMNS else run_sort(nodes)[0].select("node_id", "seq").join(nodes.select(*{"node_id": 0, **dict.fromkeys(keep)}), "node_id").select(*keep, "seq")
    if strategy == "stack":
        from .baselines import stack_sort

        return stack_sort(nodes).select(*keep, "seq")
    if strategy == "local":
        return local_sort(nodes).select(*keep, "seq")
    raise ValueError(strategy)


def preorder(rows: list[tuple]) -> list[tuple]:
    """(node_id, parent_id, local_key) rows in preorder, by recursion over sibling lists."""
    kids: dict = {}
    for r in rows:
        kids.setdefault(r[1], []).append(r)
    out, todo = [], sorted(kids.get(None, []), key=lambda r: bytes(r[2]), reverse=True)
    while todo:
        r = todo.pop()
        out.append(r)
        todo += sorted(kids.get(r[0], []), key=lambda c: bytes(c[2]), reverse=True)
    return out


def local_sort(nodes: DataFrame, most: int = 2_000_000) -> DataFrame:
    """Sort on the driver; refuses trees of more than most nodes."""
    thin = nodes.select("node_id", "parent_id", F.element_at("keys", -1).alias("k"))
    rows = thin.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("too large for a sort on the driver")
    order = [(r[0], i) for i, r in enumerate(preorder([tuple(r) for r in rows]))]
    return nodes.join(nodes.sparkSession.createDataFrame(order, "node_id string, seq long"), "node_id")


def check_sorted(rows: DataFrame, seq: str = "seq") -> DataFrame:
    """Violations: nodes whose local key is less than that of the sibling before them in the order of seq."""
    w = Window.partitionBy("parent_id").orderBy(seq)
    key = F.element_at("keys", -1)
    return rows.withColumn("before", F.lag(key).over(w)).where(F.col("before") > key).drop("before")


def tie_positions(rows: DataFrame, key: list[str], order: list[str], name: str = "tie") -> DataFrame:
    """Place of each row among those of equal key."""
    return rows.withColumn(name, (F.row_number().over(Window.partitionBy(*key).orderBy(*order)) - 1).cast("long"))
