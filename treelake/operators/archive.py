"""Archives of successive versions: one tree whose nodes carry sets of version numbers.

A node's effective set is all versions it stands in; a node whose set equals its
parent's stores none of its own. Sets are intervals, open while the node is present, so
that an unchanged node's row says the same in the next version.

merge_version brings a sorted archive and a sorted version together by absolute key, once
over both. With ``frontier="compare"`` a node whose content (type, label, value) changes
becomes an alternative: a second row of the same key with a set of its own, so every
version is read back with its contents. With ``frontier="keep"`` the content that was
archived first stays; given a frontier_type, the type of the deepest keyed nodes, all that
lies below a matching one stays as it was archived. Unkeyed siblings above the frontier are
appended as new nodes by every version (``unkeyed="append"``) or matched by value
(``"by_value"``, with an occurrence number for repeats).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.encode import enc_int, local_key, upper_bound
from ..functions.timeset import TYPE, ts_add, ts_close, ts_contains, ts_merge, ts_one
from ..plans.staging import stage

PAYLOAD = ["node_id", "parent_id", "depth", "type", "label", "value", "keys"]
COLUMNS = [*PAYLOAD, "abs_key", "eff"]


def empty_archive(nodes: DataFrame) -> DataFrame:
    """No rows; packed, if nodes are."""
    return nodes.select(*(PACKED if "lengths" in nodes.columns else PAYLOAD), "abs_key").where(F.lit(False)).withColumn("eff", F.array().cast(TYPE))


#: PAYLOAD of packed nodes.
PACKED = ["lengths" if c == "keys" else c for c in PAYLOAD]


def packed(nodes: DataFrame) -> DataFrame:
    """nodes with lengths, those of the local keys that abs_key is made of, for keys, which say the same as abs_key once more. As text: few differ, so files hold each once."""
    lengths = F.array_join(F.transform("keys", lambda k: F.length(k).cast("string")), ",")
    return nodes.withColumn("keys", lengths).withColumnRenamed("keys", "lengths")


def unpacked(nodes: DataFrame) -> DataFrame:
    lengths = F.split("lengths", ",").cast("array<int>")
    before = lambda i: F.aggregate(F.slice(lengths, F.lit(1), i), F.lit(0), lambda a, n: a + n)
    return nodes.withColumn("lengths", F.transform(lengths, lambda n, i: F.substring(F.col("abs_key"), before(i) + 1, n))).withColumnRenamed("lengths", "keys")


def _alike(archive: DataFrame, version: DataFrame) -> tuple[list[str], DataFrame]:
    """Payload columns of an archive, packed or not, and the version in the same form."""
    if "lengths" in archive.columns:
        return PACKED, version if "lengths" in version.columns else packed(version)
    return PAYLOAD, unpacked(version) if "lengths" in version.columns else version


#: What makes two nodes of one key the same alternative.
CONTENT = ["type", "label", "value"]


def join_versions(archive: DataFrame, version: DataFrame, t: int, content: bool = True) -> DataFrame:
    """Full outer join of an archive and version t: extended, ended and new sets. content: nodes must agree in it, too; else the archive's wins."""
    payload, version = _alike(archive, version)
    new = version.select(F.col("abs_key").alias("new_key"), *[F.col(c).alias(f"new_{c}") for c in payload], F.lit(True).alias("here"))
    same = F.col("abs_key") == F.col("new_key")
    if content:  # counted, so that content is no key of the join: rows are dealt and sorted by abs_key alone, as staged buckets are
        same &= reduce(Column.__add__, [F.col(c).eqNullSafe(F.col(f"new_{c}")).cast("int") for c in CONTENT]) == len(CONTENT)
    both = archive.join(new, same, "full_outer")
    now = F.lit(t)
    eff = F.when(F.col("here") & F.col("eff").isNotNull(), ts_add(F.col("eff"), now)).when(F.col("here"), ts_one(t)).otherwise(ts_close(F.col("eff"), now))
    old = F.col("eff").isNotNull()
    return both.select(*[F.when(old, F.col(c)).otherwise(F.col(f"new_{c}")).alias(c) for c in payload], F.coalesce("abs_key", "new_key").alias("abs_key"), eff.alias("eff"))


def scan_versions(archive: DataFrame, version: DataFrame, t: int, content: bool = True) -> DataFrame:
    """The same by one pass over both, range-partitioned and sorted together: each node's two rows stand side by side.

    The range exchange already keeps a key's rows in one partition, so the windows add no
    exchange, and the result stays sorted by key.
    """
    payload, version = _alike(archive, version)
    both = archive.select(*payload, "abs_key", "eff", F.lit(0).alias("side")).unionByName(version.select(*payload, "abs_key", F.lit(None).cast(TYPE).alias("eff"), F.lit(1).alias("side")))
    dealt = both.repartitionByRange("abs_key")
    w = Window.partitionBy("abs_key", *(CONTENT if content else [])).orderBy("side")
    beside = dealt.withColumns({"ahead__": F.lead("side").over(w), "behind__": F.lag("side").over(w)})
    now = F.lit(t)
    eff = F.when(F.col("side") == 1, ts_one(t)).when(F.col("ahead__") == 1, ts_add(F.col("eff"), now)).otherwise(ts_close(F.col("eff"), now))
    return beside.where("side = 0 or behind__ is null or behind__ = 1").select(*payload, "abs_key", eff.alias("eff"))


def with_unkeyed(version: DataFrame, unkeyed_types: list[str], mode: str, t: int) -> DataFrame:
    """Give unkeyed nodes keys for the join: the version itself (append), or value and occurrence (by_value)."""
    if not unkeyed_types:
        return version
    mine = F.col("type").isin(unkeyed_types)
    order = Window.partitionBy("parent_id", "type", "value").orderBy("abs_key")
    nth = F.row_number().over(order)
    flag = F.unhex(F.lit("01"))
    if mode == "append":
        key = F.concat(flag, enc_int(F.lit(t)), F.element_at("keys", -1))
    elif mode == "by_value":
        key = F.concat(flag, F.encode(F.coalesce("value", F.lit("")), "UTF-8"), F.unhex(F.lit("0000")), enc_int(nth))
    else:
        raise ValueError(mode)
    changed = version.where(mine).withColumn("keys", F.concat(F.slice("keys", F.lit(1), F.size("keys") - 1), F.array(key)))
    changed = changed.withColumn("abs_key", F.aggregate("keys", F.unhex(F.lit("")), lambda a, k: F.concat(a, k)))
    return version.where(~mine).unionByName(changed)


def merge_version(archive: DataFrame, version: DataFrame, t: int, frontier: str = "compare", frontier_type: str | None = None, unkeyed: str = "append", unkeyed_types: list[str] | None = None, exec: str = "join") -> DataFrame:
    """The archive after version t. t must be above all versions in the archive.

    frontier "compare" keeps every alternative content with a set of its own. "keep" keeps
    the content archived first; with frontier_type (the type of the frontier nodes), what a
    later version brings below a node already archived is dropped, and kept content has its
    frontier node's set.
    """
    if frontier not in ("compare", "keep") or exec not in ("join", "scan"):
        raise ValueError(f"{frontier}, {exec}")
    version = with_unkeyed(version, unkeyed_types or [], unkeyed, t)
    merged_by = scan_versions if exec == "scan" else join_versions
    if frontier == "keep" and frontier_type:
        fixed = archive.where(F.col("type") == frontier_type)
        below = version.join(fixed.select(F.col("node_id").alias("parent_id")), "parent_id", "left_semi")
        fresh = version.join(below.select("abs_key"), "abs_key", "left_anti")
        kept = archive.join(fixed.select(F.col("node_id").alias("parent_id")), "parent_id", "left_semi")
        rest = archive.join(kept.select("abs_key"), "abs_key", "left_anti")
        merged = stage(merged_by(rest, fresh, t, False), "archive-upper")
        own = merged.where(F.col("type") == frontier_type).select(F.col("node_id").alias("parent_id"), F.col("eff").alias("up"))
        return merged.unionByName(kept.join(own, "parent_id").withColumn("eff", F.col("up")).select(*COLUMNS))
    return merged_by(archive, version, t, frontier == "compare")


def merge_runs_into(archive: DataFrame, runs: DataFrame, t: int, fuse: bool = True, **options) -> DataFrame:
    """Merge the runs of version t into the archive.

    fuse: the last merge of the runs and the archive's are one, so the sorted version is
    never written and read again; else it is.
    """
    from .runs import collapse_runs, merge_runs

    version = collapse_runs(runs) if fuse else merge_runs(runs)[0].drop("seq")
    return merge_version(archive, version, t, **options)


def build_archive(versions: dict[int, DataFrame], **options) -> DataFrame:
    """Merge versions in the order of their numbers, staging each generation."""
    archive = None
    for t in sorted(versions):
        v = versions[t]
        archive = empty_archive(v) if archive is None else archive
        archive = stage(merge_version(archive, v, t, **options).select(*COLUMNS), f"archive-v{t}")
    return archive


def presence(archive: DataFrame) -> DataFrame:
    """node_id and up: the versions in which the node stands with any content. Most have but one, whose set is theirs as it is."""
    sets = archive.groupBy("node_id").agg(F.collect_list("eff").alias("sets"))
    return sets.select("node_id", F.when(F.size("sets") == 1, F.get("sets", F.lit(0))).otherwise(ts_merge(F.flatten("sets"))).alias("up"))


def own_times(archive: DataFrame, above: DataFrame | None = None) -> DataFrame:
    """archive with own: the effective set where it differs from that of the parent, else null.

    archive may be a part, if it and above hold the parents of all its nodes.
    """
    parents = archive if above is None else archive.select("node_id", "eff").unionByName(above.select("node_id", "eff"))
    up = presence(parents).withColumnRenamed("node_id", "parent_id")
    joined = archive.join(up, "parent_id", "left")
    return joined.withColumn("own", F.when(F.col("up").isNull() | (F.col("up") != F.col("eff")), F.col("eff"))).drop("up")


def retrieve(archive: DataFrame, v: int) -> DataFrame:
    """The nodes of version v: one filtered scan."""
    return archive.where(ts_contains(F.col("eff"), F.lit(v)))


def history(archive: DataFrame, prefix: bytes | Column) -> DataFrame:
    """Sets of all nodes at and below a key: a key range, pruned by the files' statistics."""
    lo = F.lit(prefix) if isinstance(prefix, (bytes, bytearray)) else prefix
    return archive.where((F.col("abs_key") >= lo) & (F.col("abs_key") < upper_bound(lo)))


def expand_keys(nodes: DataFrame, key_type: str = "#key") -> DataFrame:
    """The tree with the keys as nodes: each node but the root gets a first child that repeats its local key."""
    local = F.element_at("keys", -1)
    mark = local_key([])
    child = nodes.where("parent_id is not null").withColumns({
        "parent_id": F.col("node_id"), "node_id": F.concat(F.lit("#"), "node_id"), "depth": F.col("depth") + 1, "type": F.lit(key_type), "label": F.lit("key"), "value": F.hex(local),
        "pos": F.lit(-1).cast("long"), "keys": F.concat("keys", F.array(mark)), "abs_key": F.concat("abs_key", mark), "doc_key": F.concat("doc_key", mark),
    })
    return nodes.unionByName(child)


def compact_keys(nodes: DataFrame, key_types: list[str]) -> DataFrame:
    """Drop nodes that only repeat their parent's key; keys hold their values already."""
    return nodes.where(~F.col("type").isin(key_types))


# --- changes -----------------------------------------------------------------


def digest(nodes: DataFrame, depth: int) -> DataFrame:
    """One order-free digest of the nodes at and below each ancestor at a depth."""
    from .sort import key_prefix

    row = F.xxhash64("abs_key", "type", "label", "value")
    return nodes.groupBy(key_prefix("keys", depth).alias("cut")).agg(F.count("*").alias("n"), F.sum(row.cast("decimal(38,0)")).alias("digest"))


def diff_versions(a: DataFrame, b: DataFrame, prune_depth: int | None = None) -> DataFrame:
    """abs_key, op (insert, delete or change), type, depth, label, old_value, new_value and parent_key.

    prune_depth compares digests of subtrees first and looks only into those that differ.
    """
    if prune_depth is not None:
        from .sort import key_prefix

        da, db = digest(a, prune_depth), digest(b, prune_depth).withColumnsRenamed({"n": "n2", "digest": "digest2"})
        cuts = da.join(db, "cut", "full_outer").where(~(F.col("n").eqNullSafe(F.col("n2")) & F.col("digest").eqNullSafe(F.col("digest2")))).select("cut")
        cuts = stage(cuts, "changed-cuts")
        narrow = lambda x: x.withColumn("cut", key_prefix("keys", prune_depth)).join(cuts, "cut", "left_semi").drop("cut")
        a, b = narrow(a), narrow(b)
    parent = F.aggregate(F.slice("keys", F.lit(1), F.size("keys") - 1), F.unhex(F.lit("")), lambda k, more: F.concat(k, more))
    side = lambda x, p: x.select("abs_key", *[F.col(c).alias(f"{p}_{c}") for c in ("type", "label", "value", "depth")], parent.alias(f"{p}_parent"), F.lit(True).alias(f"in_{p}"))
    both = side(a, "old").join(side(b, "new"), "abs_key", "full_outer")
    op = F.when(F.col("in_new").isNull(), "delete").when(F.col("in_old").isNull(), "insert").when(~F.col("old_value").eqNullSafe(F.col("new_value")), "change")
    out = both.withColumn("op", op).where("op is not null")
    return out.select("abs_key", "op", F.coalesce("old_type", "new_type").alias("type"), F.coalesce("old_depth", "new_depth").alias("depth"), F.coalesce("old_label", "new_label").alias("label"), "old_value", "new_value", F.coalesce("old_parent", "new_parent").alias("parent_key"))


def topmost(changes: DataFrame) -> DataFrame:
    """Inserted and deleted nodes whose parent did not come or go with them."""
    rows = changes.where("op <> 'change'")
    up = rows.select(F.col("abs_key").alias("up_key"), F.col("op").alias("up_op"))
    near = rows.join(up, (F.col("parent_key") == F.col("up_key")) & (F.col("op") == F.col("up_op")), "left_anti").drop("parent_key")
    return near.unionByName(changes.where("op = 'change'").drop("parent_key"))
