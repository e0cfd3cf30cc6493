"""The methods that the run sorter and the archive merge are measured against."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cost import Phases
from ..plans.staging import number_rows, shuffles_released, stage

BLOCK_BYTES = 65_536
THRESHOLD_BYTES = 131_072


def flat_path_sort(nodes: DataFrame) -> DataFrame:
    """Write out every root-to-leaf path, sort the records, rebuild the nodes from their prefixes.

    The whole path is carried and compared for every leaf, and every inner node once for
    each leaf below it: what this approach is criticised for.
    """
    inner = nodes.select(F.col("parent_id").alias("node_id")).where("node_id is not null").distinct()
    leaves = nodes.join(inner, "node_id", "left_anti").select("keys", F.col("abs_key").alias("path"))
    records = stage(leaves.repartitionByRange("path").sortWithinPartitions("path"), "paths")
    prefixes = records.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("keys")), lambda n: F.slice("keys", F.lit(1), n))).alias("p")).distinct()
    rebuilt = prefixes.select(F.aggregate("p", F.unhex(F.lit("")), lambda a, k: F.concat(a, k)).alias("abs_key"))
    return number_rows(rebuilt.join(nodes, "abs_key"), [F.col("abs_key")])


def flat_run_sort(rows: DataFrame, key: str, mem_records: int, fan_in: int = 16, segments: int | None = None) -> tuple[DataFrame, DataFrame, int]:
    """External mergesort of flat records by a binary key: rows with seq, the runs, the merge levels."""
    from .runs import form_runs, merge_runs

    root = b"\x00"
    doc = rows.withColumn("doc_key", F.concat(F.unhex(F.lit("00")), F.col(key))) if "doc_key" not in rows.columns else rows
    flat = doc.select(
        F.lit(1).alias("depth"), "node_id", F.lit("root").alias("parent_id"), "type", "label", "value", F.array(F.lit(root), F.col(key)).alias("keys"), F.concat(F.lit(root), F.col(key)).alias("abs_key"), "doc_key"
    )
    runs = stage(form_runs(flat, mem_records + 1, segments=segments), "flat-runs")
    merged, levels = merge_runs(runs, "levelled", fan_in)
    return merged.where("depth = 1").withColumn("seq", F.col("seq") - 1), runs, levels


def stack_sort(nodes: DataFrame, threshold_bytes: int = THRESHOLD_BYTES, phases: Phases | None = None) -> DataFrame:
    """Bottom-up sort: subtrees beyond a threshold are sorted, set aside and replaced by pointers.

    One round a level packs sorted child blobs under their parents; a blob beyond the
    threshold goes to the run table. The reconstruction follows pointers from the root,
    round by round, in whatever order they come. phases takes the seconds of packing
    and of reconstruction.
    """
    phases = phases or Phases()
    with phases("pack"):
        packed, aside = _pack(nodes, threshold_bytes)
    if packed is None:
        return nodes.withColumn("seq", F.lit(0).cast("long"))
    with phases("reconstruct"):
        return _reconstruct(nodes, packed, aside)


def _pack(nodes: DataFrame, threshold_bytes: int) -> tuple[DataFrame | None, DataFrame | None]:
    """The root's blob and the blobs set aside, by their pointers."""
    deepest = nodes.agg(F.max("depth")).first()[0]
    if deepest is None:
        return None, None
    item = F.struct(F.col("node_id").alias("node"), F.lit(None).cast("string").alias("pointer"))
    base = nodes.select("node_id", "parent_id", "depth", F.element_at("keys", -1).alias("key"), F.length("abs_key").alias("bytes"), item.alias("item"))
    below, aside = None, None
    for d in range(deepest, -1, -1):
        level = base.where(F.col("depth") == d)
        none = F.array().cast("array<struct<node:string,pointer:string>>")
        if below is None:
            packed = level.select("node_id", "parent_id", "key", F.col("bytes").cast("long").alias("bytes"), F.array("item").alias("blob"))
        else:
            kids = below.groupBy("parent_id").agg(F.array_sort(F.collect_list(F.struct("key", "node_id", "blob"))).alias("kids"), F.sum("bytes").alias("more"))
            kids = kids.select(F.col("parent_id").alias("node_id"), F.flatten(F.transform("kids", lambda k: k["blob"])).alias("rest"), "more")
            joined = level.join(kids, "node_id", "left")
            packed = joined.select("node_id", "parent_id", "key", (F.col("bytes") + F.coalesce("more", F.lit(0))).alias("bytes"), F.concat(F.array("item"), F.coalesce("rest", none)).alias("blob"))
        packed = stage(packed, "stack-level")
        if d:
            large = F.col("bytes") > threshold_bytes
            run = packed.where(large).select(F.col("node_id").alias("pointer"), "blob")
            aside = run if aside is None else aside.unionByName(run)
            pointer = F.array(F.struct(F.lit(None).cast("string").alias("node"), F.col("node_id").alias("pointer")))
            below = packed.select("node_id", "parent_id", "key", F.when(large, F.lit(16)).otherwise(F.col("bytes")).cast("long").alias("bytes"), F.when(large, pointer).otherwise(F.col("blob")).alias("blob"))
    return packed, aside


def _reconstruct(nodes: DataFrame, packed: DataFrame, aside: DataFrame | None) -> DataFrame:
    """Follow the pointers from the root down, round by round, and number the nodes."""
    rows = packed.select(F.posexplode("blob").alias("at", "item")).select(F.array("at").alias("place"), "item.node", "item.pointer")
    done = None
    while True:
        rows = stage(rows, "stack-out")
        ready = rows.where("node is not null").select("place", F.col("node").alias("node_id"))
        done = ready if done is None else done.unionByName(ready)
        waiting = rows.where("pointer is not null")
        if waiting.isEmpty():
            break
        rows = waiting.join(aside, "pointer").select("place", F.posexplode("blob").alias("at", "item")).select(F.concat("place", F.array("at")).alias("place"), "item.node", "item.pointer")
    return number_rows(done.join(nodes, "node_id"), [F.col("place")]).drop("place")


def merge_version_unsorted(archive: DataFrame, version: DataFrame, t: int, content: bool = True) -> DataFrame:
    """Archive merge on unsorted inputs: a hash join, no order kept."""
    from .archive import join_versions

    return join_versions(archive, version.hint("shuffle_hash"), t, content)


def diff_local(a: list[tuple], b: list[tuple]) -> list[tuple]:
    """Change detection in memory: (key, payload) rows to (key, op, old, new)."""
    old, new = dict(a), dict(b)
    out = [(k, "delete", v, None) for k, v in old.items() if k not in new]
    out += [(k, "insert", None, v) for k, v in new.items() if k not in old]
    return sorted(out + [(k, "change", old[k], v) for k, v in new.items() if k in old and old[k] != v])


#: Rows of both versions that a task of diff_in_parts holds in dictionaries.
PART_ROWS = 200_000
CHANGE_SCHEMA = "type string, label string, node_id string, op string, old_value string, new_value string"


def diff_in_parts(a: DataFrame, b: DataFrame, part_rows: int | None = None) -> DataFrame:
    """diff_local for two unsorted versions of any size: dealt by a hash of the node's id, each part in the memory of one task."""
    columns = ["node_id", "type", "label", "value"]
    both = stage(a.select(*columns, F.lit(False).alias("new")).unionByName(b.select(*columns, F.lit(True).alias("new"))), "two-versions")
    parts = max(1, -(-both.count() // (part_rows or PART_ROWS)))

    def run(batches):
        import pyarrow as pa

        old, new = {}, {}
        for batch in batches:
            for k, kind, label, value, later in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                (new if later else old)[k] = (kind, label, value)
        found = diff_local(*[[(k, r[2]) for k, r in side.items()] for side in (old, new)])
        rows = [(*(old.get(k) or new[k])[:2], k, op, before, after) for k, op, before, after in found]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.string()) for c in zip(*rows, strict=True)], names=[c.split()[0] for c in CHANGE_SCHEMA.split(", ")])

    return both.repartition(parts, "node_id").mapInArrow(run, CHANGE_SCHEMA)


def snapshots_size(versions: list[DataFrame]) -> int:
    """Rows of keeping every version in full."""
    rows = 0
    for v in versions:
        with shuffles_released(v.sparkSession):
            rows += v.count()
    return rows


