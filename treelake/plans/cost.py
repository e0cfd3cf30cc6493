"""Cost models: passes and I/O of the run sorter, merge levels, numbers of outcomes."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def ceil_div(a: int, b: int) -> int:
    return -(-a // b)


def merge_levels(runs: int, fan_in: int) -> int:
    """Rounds of merging fan_in runs at a time until one is left."""
    if fan_in < 2:
        raise ValueError("fan_in must be 2 at least")
    levels = 0
    while runs > 1:
        runs, levels = ceil_div(runs, fan_in), levels + 1
    return levels


def io_model(tree_pages: int, mem_pages: int) -> dict[str, int]:
    """Runs of twice the memory, merged memory less one at a time: runs, levels, passes, pages moved."""
    if mem_pages < 3:
        raise ValueError("mem_pages must be 3 at least")
    runs = max(1, ceil_div(tree_pages, 2 * (mem_pages - 1)))
    levels = merge_levels(runs, mem_pages - 1)
    return {"runs": runs, "levels": levels, "passes": 1 + levels, "io": 2 * tree_pages * (1 + levels)}


def io_grid(spark: SparkSession, trees: list[int], memories: list[int]) -> DataFrame:
    rows = [(t, m, *io_model(t, m).values()) for t in trees for m in memories]
    return spark.createDataFrame(rows, "tree_pages long, mem_pages long, runs long, levels long, passes long, io long")


def io_costs(trees: DataFrame, memories: list[int], pages: str = "tree_pages") -> DataFrame:
    """trees beside every memory size, with the columns of io_model, each row worked out by Spark."""
    if min(memories) < 3:
        raise ValueError("mem_pages must be 3 at least")
    rows = trees.withColumn("mem_pages", F.explode(F.array(*[F.lit(m).cast("long") for m in memories])))
    rows = rows.withColumn("runs", F.expr(f"greatest(1L, ({pages} + 2 * (mem_pages - 1) - 1) div (2 * (mem_pages - 1)))"))
    # fan-in is 2 at least, so 63 rounds bring any count of runs down to one
    left = "aggregate(sequence(1, 63), struct(runs as cur, 0L as n), (s, i) -> if(s.cur > 1, struct((s.cur + mem_pages - 2) div (mem_pages - 1) as cur, s.n + 1L as n), s), s -> s.n)"
    rows = rows.withColumn("levels", F.expr(left)).withColumn("passes", F.col("levels") + 1)
    return rows.withColumn("io", 2 * F.col(pages) * F.col("passes"))


def log_outcomes(n: int, fan_out: int) -> float:
    """Natural log of the number of sort results of a tree of n nodes with this fan-out."""
    full, rest = divmod(n - 1, fan_out)
    return full * math.lgamma(fan_out + 1) + math.lgamma(rest + 1)


def log_outcomes_flat(n: int) -> float:
    return math.lgamma(n + 1)


def log_outcomes_exact(nodes: DataFrame) -> DataFrame:
    """Sum over all parents of log(children!), by fan-out: sums of logs, no gamma function needed."""
    fans = nodes.where("parent_id is not null").groupBy("parent_id").agg(F.count("*").alias("fan")).groupBy("fan").agg(F.count("*").alias("parents"))
    logs = F.aggregate(F.sequence(F.lit(1).cast("long"), F.col("fan")), F.lit(0.0), lambda s, k: s + F.log(k.cast("double")))
    return fans.agg(F.coalesce(F.sum(F.col("parents") * logs), F.lit(0.0)).alias("log_outcomes"))


class Phases:
    """Wall-clock seconds by phase: with phases("merge"): ..."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    def __call__(self, name: str):
        return _Phase(self.seconds, name)

    def shares(self) -> dict[str, float]:
        total = sum(self.seconds.values())
        return {k: v / total if total else 0.0 for k, v in self.seconds.items()}


class _Phase:
    def __init__(self, seconds: dict[str, float], name: str) -> None:
        self.seconds, self.name = seconds, name

    def __enter__(self) -> None:
        self.began = time.perf_counter()

    def __exit__(self, *_) -> None:
        self.seconds[self.name] = self.seconds.get(self.name, 0.0) + time.perf_counter() - self.began


def tree_differences(a: DataFrame, b: DataFrame, columns: list[str]) -> DataFrame:
    """Places (seq) at which two sorted trees differ in any of the columns, or that only one of them has."""
    left = a.select("seq", F.struct(*columns).alias("left"))
    right = b.select("seq", F.struct(*columns).alias("right"))
    return left.join(right, "seq", "full_outer").where(~F.col("left").eqNullSafe(F.col("right")))


def assert_same_tree(a: DataFrame, b: DataFrame, columns: list[str]) -> None:
    """Raise unless two sorted trees agree row by row."""
    wrong = tree_differences(a, b, columns).orderBy("seq").limit(5).collect()
    if wrong:
        raise AssertionError(f"trees differ, first at {wrong}")


def duration_mean(fn, repeats: int = 5, cold: bool = True, spark: SparkSession | None = None) -> float:
    """Mean wall-clock seconds of repeated runs; cold clears what is cached before each."""
    total = 0.0
    for _ in range(repeats):
        if cold and spark is not None:
            spark.catalog.clearCache()
        began = time.perf_counter()
        fn()
        total += time.perf_counter() - began
    return total / repeats


def speedup(baseline_s: float, method_s: float) -> float:
    return baseline_s / method_s
