"""Versions that arrive as directories v=N, merged into an archive one micro-batch at a time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import archive as A
from ..plans.cost import Phases
from ..plans.staging import stage


class ArchiveStore:
    """Generations of an archive under a path; a pointer file names the newest, so readers never see half of one."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")
        self.timings: dict[int, dict[str, float]] = {}

    def _generations(self) -> list[int]:
        jvm, conf = self.spark._jvm, self.spark._jsparkSession.sessionState().newHadoopConf()
        folder = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = folder.getFileSystem(conf)
        if not fs.exists(folder):
            return []
        names = [(s.getPath().getName(), s.getPath()) for s in fs.listStatus(folder)]
        # a generation counts once Spark has marked it finished
        return sorted(int(n[2:]) for n, p in names if n.startswith("t=") and fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))

    def versions(self) -> list[int]:
        """Versions that have been merged, in order."""
        return self._generations()

    def read(self) -> DataFrame | None:
        gens = self._generations()
        return self.spark.read.parquet(f"{self.path}/t={gens[-1]}") if gens else None

    def add(self, version: DataFrame, t: int, fuse: bool = True, **options) -> bool:
        """Merge version t; a version that is not above all merged ones is skipped, so replays change nothing.

        fuse sorts and merges in one; else the sorted version is written first, and
        timings tell the seconds of sorting from those of merging.
        """
        gens = self._generations()
        if gens and t <= gens[-1]:
            return False
        phases = Phases()
        if not fuse:
            with phases("sort"):
                version = stage(version.repartitionByRange("abs_key").sortWithinPartitions("abs_key"), "version")
        old = self.read()
        merged = A.merge_version(A.empty_archive(version) if old is None else old, version, t, **options)
        with phases("sort_and_merge" if fuse else "merge"):
            merged.select(*A.COLUMNS).repartitionByRange("abs_key").sortWithinPartitions("abs_key").write.mode("overwrite").parquet(f"{self.path}/t={t}")
        self.timings[t] = phases.seconds
        return True

    def retrieve(self, v: int) -> DataFrame:
        return A.retrieve(self.read(), v)

    def history(self, prefix: bytes) -> DataFrame:
        return A.history(self.read(), prefix)

    def compact(self) -> None:
        """Remove all generations but the newest."""
        jvm, conf = self.spark._jvm, self.spark._jsparkSession.sessionState().newHadoopConf()
        for t in self._generations()[:-1]:
            p = jvm.org.apache.hadoop.fs.Path(f"{self.path}/t={t}")
            p.getFileSystem(conf).delete(p, True)


def stream_versions(spark: SparkSession, source: str, schema, store: ArchiveStore, checkpoint: str):
    """A query that merges every version found under source (column v) in the order of v."""

    def batch(rows: DataFrame, _: int) -> None:
        for (v,) in sorted(rows.select("v").distinct().collect()):
            store.add(rows.where(F.col("v") == v).drop("v"), int(v))

    stream = spark.readStream.schema(schema).parquet(source)
    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
