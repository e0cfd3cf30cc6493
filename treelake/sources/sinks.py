"""Sorted tables with a manifest, and run tables on disk."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_sorted(nodes: DataFrame, path: str, manifest: bool = True, partition_by: list[str] | None = None, partitions: int | None = None) -> None:
    """Range-partitioned Parquet in key order; the manifest has a row for each bucket with its least and greatest key."""
    dealt = nodes.repartitionByRange(partitions, "abs_key") if partitions else nodes.repartitionByRange("abs_key")
    rows = dealt.sortWithinPartitions("abs_key").withColumn("bucket", F.spark_partition_id())
    writer = rows.write.mode("overwrite")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(f"{path}/data")
    if manifest:
        table = nodes.sparkSession.read.parquet(f"{path}/data")
        bounds = table.groupBy("bucket").agg(F.min("abs_key").alias("min_key"), F.max("abs_key").alias("max_key"), F.count("*").alias("rows"))
        bounds.coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")


def read_sorted(spark: SparkSession, path: str, lo: bytes | None = None, hi: bytes | None = None) -> DataFrame:
    """The table, or the key range [lo, hi): buckets outside it are pruned by the manifest, row groups by statistics."""
    rows = spark.read.parquet(f"{path}/data")
    if lo is None and hi is None:
        return rows
    m = spark.read.parquet(f"{path}/manifest")
    if lo is not None:
        m = m.where(F.col("max_key") >= F.lit(lo))
        rows = rows.where(F.col("abs_key") >= F.lit(lo))
    if hi is not None:
        m = m.where(F.col("min_key") < F.lit(hi))
        rows = rows.where(F.col("abs_key") < F.lit(hi))
    wanted = [r[0] for r in m.select("bucket").collect()]
    return rows.where(F.col("bucket").isin(wanted)) if wanted else rows.where(F.lit(False))


def write_runs(runs: DataFrame, path: str) -> None:
    """A run table partitioned by segment and run, in run order."""
    runs.repartition("segment_id", "run_id").sortWithinPartitions("segment_id", "run_id", "seq").write.mode("overwrite").partitionBy("segment_id", "run_id").parquet(path)


def read_runs(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


PLAIN = ("csv", "json", "orc", "text")


def write_plain(rows: DataFrame, path: str, format: str, header: bool = True) -> None:
    """Rows as CSV, JSON lines, ORC or tab-separated text; keys, which are binary, as hex, and lists of them joined by a slash (ORC keeps them as they are)."""
    if format not in PLAIN:
        raise ValueError(format)
    if format == "orc":
        rows.write.mode("overwrite").orc(path)
        return
    columns = []
    for f in rows.schema.fields:
        kind = f.dataType.simpleString()
        c = F.hex(f.name) if kind == "binary" else F.array_join(F.transform(f.name, F.hex), "/") if kind == "array<binary>" else F.to_json(f.name) if kind.startswith(("array", "map", "struct")) else F.col(f.name)
        columns.append(c.alias(f.name))
    flat = rows.select(*columns)
    if format == "text":
        flat.select(F.concat_ws("\t", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in flat.columns]).alias("value")).write.mode("overwrite").text(path)
    elif format == "csv":
        flat.write.mode("overwrite").option("header", header).csv(path)
    else:
        flat.write.mode("overwrite").json(path)
