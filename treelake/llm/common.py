"""Shared helpers: staged tables, worker caches, zero-copy text buffers, components."""

from __future__ import annotations

import sys
import tempfile
import types
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


# --- staged tables -----------------------------------------------------------


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share. A private one is made only where none is named and all runs on one machine (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir names no folder: executors on several machines need a shared one")
    kept = getattr(spark, "_treelake_shared", None)
    if kept is None:
        kept = spark._treelake_shared = "file://" + tempfile.mkdtemp(prefix="treelake-")
    return kept


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._treelake_path = path
    return out


def drop_staged(*frames: DataFrame | None) -> None:
    """Remove staged tables that no later plan reads."""
    for df in frames:
        path = getattr(df, "_treelake_path", None)
        if path:
            jvm = df.sparkSession._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


# --- Python workers ----------------------------------------------------------


def worker_cache(name: str, build):
    """A value kept for the life of a Python worker, across tasks."""
    state = sys.modules.setdefault("_treelake_worker_state", types.ModuleType("_treelake_worker_state"))
    if not hasattr(state, name):
        setattr(state, name, build())
    return getattr(state, name)


def tidy() -> None:
    """Give freed memory back to the machine at the end of a task: a worker may idle beside the JVM for long."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library: nothing to give back by hand
        pass


def utf8_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; a null is an empty text. Copies nothing."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    kind = np.int64 if wide else np.int32
    if offsets is None or len(column) == 0:
        return np.empty(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    at = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit split-mix generator, elementwise."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that df does not have, whatever extra columns it brings."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted += "_"
    return wanted


def usable_vector(name: str) -> Column:
    """Whether an array column of doubles is not empty or zero and all of it is finite."""
    finite = F.forall(name, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf")))
    return finite & F.exists(name, lambda c: c != 0)


def letters(c: Column) -> Column:
    return c.rlike(r"\p{L}")


# --- hot keys ----------------------------------------------------------------

#: Rows of one key that a join leaves together, and hot keys that are broadcast.
HOT_ROWS = 512
MAX_HOT = 100_000


def spread_join(many: DataFrame, one: DataFrame, key: str, by: str, how: str = "inner", hot_rows: int | None = None, counted: DataFrame | None = None) -> DataFrame:
    """many joined with one (a row a key at most) on key, the rows of a hot key dealt to several partitions.

    Keys of more than hot_rows rows get as many salts as they have times that, chosen by a
    hash of column by; one's row of such a key is repeated for each. counted is a cheaper
    table with the keys of many, or one that has their counts in a column size. The counts meet on the map side, and each hot key
    stands for hot_rows rows at least, so their table is small; it is broadcast up to MAX_HOT.
    """
    hot_rows = hot_rows or HOT_ROWS
    counted = many if counted is None else counted
    sizes = counted.select(key, F.col("size").alias("hot__")) if "size" in counted.columns else counted.groupBy(key).agg(F.count("*").alias("hot__"))
    hot = sizes.where(F.col("hot__") > hot_rows).select(key, F.ceil(F.col("hot__") / hot_rows).cast("int").alias("salts__"))
    hot = stage(hot, "hot-keys")
    few = hot.limit(MAX_HOT + 1).count()
    if not few:
        return many.join(one, key, how)
    if few <= MAX_HOT:
        hot = F.broadcast(hot)
    spread = many.join(hot, key, "left").withColumn("salt__", F.when(F.col("salts__").isNull(), 0).otherwise(F.pmod(F.xxhash64(by, F.lit(5)), F.col("salts__"))).cast("int"))
    dealt = one.join(hot.withColumnRenamed("salts__", "copies__"), key, "left").withColumn("salt__", F.explode(F.sequence(F.lit(0), F.coalesce("copies__", F.lit(1)) - 1))).drop("copies__")
    return spread.join(dealt, [key, "salt__"], how).drop("salt__", "salts__")


#: Ids that are broadcast to pick rows of a wide table: some 100 MB at most.
MAX_IDS = 2_000_000


def pick_rows(wide: DataFrame, ids: DataFrame, key: str, how: str, most: int | None = None) -> DataFrame:
    """wide rows whose key is (left_semi) or is not (left_anti) among staged distinct ids.

    Up to MAX_IDS of them are broadcast, so that wide rows (texts) are not shuffled. By
    default Spark decides by an estimate of bytes that moderate tables exceed.
    """
    few = ids.count() <= (MAX_IDS if most is None else most)
    return wide.join(F.broadcast(ids) if few else ids, key, how)


# --- components --------------------------------------------------------------


def _forest(batches):
    """Union-find over the edges of one partition; gives (node, least node of its set)."""
    parent: dict[int, int] = {}

    def find(x):
        root = x
        while parent.setdefault(root, root) != root:
            root = parent[root]
        while parent[x] != root:
            parent[x], x = root, parent[x]
        return root

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            ra, rb = find(a), find(b)
            if ra != rb:
                parent[max(ra, rb)] = min(ra, rb)
    nodes = [x for x in parent if find(x) != x]
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([find(x) for x in nodes], pa.int64())], names=["a", "b"])


#: Edges that one task may unite by itself (a few MB).
ONE_TASK_EDGES = 100_000


def components(edges: DataFrame, max_rounds: int = 60, one_task_edges: int = ONE_TASK_EDGES) -> DataFrame:
    """Least node reachable from each node of an edge table (a, b long): columns node, component.

    Union-find inside partitions first thins the edges to forests. Up to one_task_edges
    of them are united by one task, a bound that does not grow with the data; beyond it,
    each round hooks every component to its least neighbour, shortens the pointers by joining them with themselves, and
    contracts the edges. Rows: nodes that have an edge to another node. Loops and
    repeated edges are harmless; an empty edge table gives an empty result.
    """
    thin = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    live = stage(thin.mapInArrow(_forest, "a long, b long"), "cc-edges")
    if live.count() <= one_task_edges:
        return stage(live.coalesce(1).mapInArrow(_forest, "a long, b long").toDF("node", "component"), "cc-labels")
    labels = None
    for _ in range(max_rounds):
        if live.isEmpty():
            break
        hook = live.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("up"))
        hook = stage(hook, "cc-hook")
        while True:
            far = hook.select(F.col("node").alias("up"), F.col("up").alias("top"))
            jumped = hook.join(far, "up", "left").select("node", F.coalesce("top", "up").alias("up"), F.col("top").isNotNull().alias("moved"))
            jumped = stage(jumped, "cc-jump")
            moved = not jumped.where("moved").isEmpty()
            drop_staged(hook)
            hook = jumped
            if not moved:
                break
        step = hook.select("node", F.col("up").alias("component"))
        if labels is None:
            merged = step
        else:
            moved_to = step.select(F.col("node").alias("component"), F.col("component").alias("top"))
            old = labels.join(moved_to, "component", "left").select("node", F.coalesce("top", "component").alias("component"))
            merged = old.unionByName(step.join(labels.select("node"), "node", "left_anti"))
        merged = stage(merged, "cc-labels")
        to = hook.select(F.col("node"), "up")
        nxt = (
            live.join(to.select(F.col("node").alias("a"), F.col("up").alias("ra")), "a", "left")
            .join(to.select(F.col("node").alias("b"), F.col("up").alias("rb")), "b", "left")
            .select(F.coalesce("ra", "a").alias("x"), F.coalesce("rb", "b").alias("y"))
            .where("x <> y")
            .select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b"))
            .distinct()
        )
        nxt = stage(nxt.mapInArrow(_forest, "a long, b long"), "cc-edges")
        drop_staged(live, labels, hook)
        live, labels = nxt, merged
    else:
        raise RuntimeError("components did not settle")
    if labels is None:
        return edges.sparkSession.createDataFrame([], "node long, component long")
    return labels
