"""Staged tables in the folder that all executors share, and numbering of sorted rows."""

from __future__ import annotations

import re
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A given table; only the columns and rows that a plan needs are read."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share, as the session names it; on one machine without such a setting a temporary one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir names no folder: executors on several machines need a shared one")
    kept = getattr(spark, "_treelake_shared", None)
    if kept is None:
        kept = spark._treelake_shared = "file://" + tempfile.mkdtemp(prefix="treelake-")
    return kept


#: Spark's setting to remove the files of a query's shuffles when the query ends; else they stay until the driver's memory is collected.
RELEASE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


#: Settings under which tables staged in buckets are read bucket by bucket and taken to be in the order they were written in.
BY_BUCKET = {"spark.sql.sources.bucketing.autoBucketedScan.enabled": "false", "spark.sql.legacy.bucketedTableScan.outputOrdering": "true"}


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]):
    before = {k: spark.conf.get(k, None) for k in values}
    for k, v in values.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def shuffles_released(spark: SparkSession):
    """What runs inside leaves no shuffle files behind; nothing may read them again."""
    return settings(spark, {RELEASE: "true"})


def stage(df: DataFrame, name: str, codec: str | None = None, buckets: int | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: cuts the lineage, survives lost executors. codec: how files are compressed, if not as the session says.

    buckets: the table is dealt into so many by abs_key, each in its order, and says so;
    tables of as many buckets are joined by key without an exchange or a sort.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if buckets:
        return _stage_buckets(df, path, codec, buckets)
    with shuffles_released(spark):
        (df.write.option("compression", codec) if codec else df.write).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._treelake_path = path
    return out


def _stage_buckets(df: DataFrame, path: str, codec: str | None, buckets: int) -> DataFrame:
    """Only a table of the session's catalog can tell a plan of its buckets; its files are in the shared folder as others are."""
    spark, table = df.sparkSession, f"staged_{uuid.uuid4().hex}"
    columns = ", ".join(f"`{c}` {kind}" for c, kind in df.dtypes)
    options = f"options (compression '{codec}')" if codec else ""
    spark.sql(f"create table {table} ({columns}) using parquet {options} clustered by (abs_key) sorted by (abs_key) into {buckets} buckets location '{path}'")
    with settings(spark, {RELEASE: "true"} | BY_BUCKET):
        df.write.insertInto(table)
    out = spark.table(table)
    out._treelake_path, out._treelake_table = path, table
    return out


def read_staged(frames: list[DataFrame]) -> DataFrame:
    """Staged tables of one schema as one table: a single scan."""
    return frames[0].sparkSession.read.schema(frames[0].schema).parquet(*[df._treelake_path for df in frames])


def drop_staged(*frames: DataFrame) -> None:
    """Remove staged tables that no later plan reads."""
    for df in frames:
        path = getattr(df, "_treelake_path", None)
        if path:
            if hasattr(df, "_treelake_table"):
                df.sparkSession.sql(f"drop table if exists {df._treelake_table}")
            jvm = df.sparkSession._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


#: Operators whose repeated evaluation costs more than writing their rows once.
DERIVED = re.compile(r"\b(Join|Aggregate|Window|Generate|Distinct|Deduplicate|MapInArrow|MapInPandas|FlatMapGroups\w*|RepartitionByExpression)\b")


def settle(df: DataFrame, name: str = "settled") -> DataFrame:
    """df, staged if it is more than a scan: a range exchange reads its input twice, once for bounds."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return stage(df, name) if DERIVED.search(plan) else df


def number_rows(df: DataFrame, order: list[Column], exchange: list[Column] | None = None, name: str = "seq", partitions: int | None = None, keep: list[str] | None = None, settled: bool = False) -> DataFrame:
    """Rows with their place (from 0) in the total order, without a one-task window.

    The rows are range-partitioned (by exchange, a prefix of the order, if given), sorted
    inside partitions and staged with their partition and place; the driver collects one
    count a partition and adds offsets. keep names the columns that are staged and come
    out; the order's columns need not be among them. settled: df is cheap to evaluate twice.
    """
    given, df = df, df if settled else settle(df, "unsorted")
    by = exchange or order
    dealt = df.repartitionByRange(partitions, *by) if partitions else df.repartitionByRange(*by)
    sorted_rows = dealt.sortWithinPartitions(*order).select(*(keep or df.columns))
    marked = sorted_rows.withColumn("mid__", F.monotonically_increasing_id())
    placed = stage(marked.withColumn("pid__", F.shiftright("mid__", 33).cast("int")).withColumn("mid__", F.col("mid__").bitwiseAND((1 << 33) - 1)), "sorted")
    if df is not given:
        drop_staged(df)
    counts = sorted(placed.groupBy("pid__").count().collect())
    offsets, total = {}, 0
    for pid, n in counts:
        offsets[pid] = total
        total += n
    if not offsets:
        return placed.withColumn(name, F.lit(0).cast("long")).drop("mid__", "pid__")
    spark = df.sparkSession
    table = spark.createDataFrame(list(offsets.items()), "pid__ int, offset__ long")
    return placed.join(F.broadcast(table), "pid__").withColumn(name, F.col("mid__") + F.col("offset__")).drop("mid__", "pid__", "offset__")
