"""Mixing sources to target weights by Poisson replication.

Every source has a mean repetition rate = its target share of the wanted total over
its number of documents. A document's number of copies inverts the Poisson
distribution of that rate at a point in [0, 1) set by a hash of seed and id: the copies
are those of independent draws, yet the same in every run. The documents are exploded
by their count and dealt out anew by a hash of seed, id and copy, in whose order each
partition is written: a global shuffle.

Source counts cover all rows. Only the table of sources is broadcast, and only when it
has at most MAX_BROADCAST sources; beyond that it is joined by a shuffle.

Results: a null source is a source of its own (an empty name is another). Rows of one
id are replicated alike; a null id is drawn as one id. A source without weight gives no
rows. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import free_name, spread_join

#: Sources whose rates (about 1 kB each at most) are broadcast.
MAX_BROADCAST = 10_000
SEED = 20240229


def unit_hash(*parts: Column) -> Column:
    """A double in [0, 1) from the first 52 bits of a digest of the parts, joined by a bar."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("double") / float(1 << 52)


def poisson_steps(rate: Column) -> Column:
    """Cumulative probabilities of 0, 1, 2, ... events, until the tail is far below 2**-52."""
    last = F.ceil(rate + 12 * F.sqrt(rate) + 24).cast("int")
    start = F.struct((-rate).alias("log_p"), F.exp(-rate).alias("sum"), F.array(F.exp(-rate)).alias("steps"))

    def add(acc, k):
        log_p = acc["log_p"] + F.log(rate / k)
        total = acc["sum"] + F.exp(log_p)
        return F.struct(log_p.alias("log_p"), total.alias("sum"), F.concat(acc["steps"], F.array(total)).alias("steps"))

    return F.aggregate(F.sequence(F.lit(1), last), start, add, lambda acc: acc["steps"])


def source_rates(docs: DataFrame, source: str = "source", weights: dict[str, float] | None = None, total: float | None = None, temperature: float = 0.5) -> DataFrame:
    """Source, its count and its mean repetition rate.

    weights gives target shares (scaled to add up to 1; other sources get none); by
    default the share goes with the count to the power temperature. total is the
    wanted number of rows, by default as many as there are.
    """
    counts = docs.groupBy(F.col(source).alias("source")).agg(F.count("*").alias("n"))
    if weights is None:
        mass = F.pow(F.col("n").cast("double"), F.lit(temperature))
    else:
        pairs = [F.lit(x) for kv in weights.items() for x in kv]
        mass = F.coalesce(F.create_map(*pairs)[F.col("source")], F.lit(0.0)) if pairs else F.lit(0.0)
    counts = counts.withColumn("mass", mass.cast("double"))
    sums = counts.agg(F.sum("mass").alias("all_mass"), F.sum("n").cast("double").alias("all_n"))
    rate = F.col("mass") / F.col("all_mass") * (F.col("all_n") if total is None else F.lit(float(total))) / F.col("n")
    # one row of sums, beside each source
    return counts.join(F.broadcast(sums)).where("all_mass > 0 and mass > 0").select("source", "n", rate.alias("rate"))


def poisson_mix(docs: DataFrame, key: str = "doc_id", source: str = "source", weights: dict[str, float] | None = None, total: float | None = None, temperature: float = 0.5, seed: int = SEED, copy: str = "copy", shuffle_key: str = "shuffle_key") -> DataFrame:
    """docs, each row as often as drawn, with its copy (from 1) and shuffle key (order of the global shuffle); columns of these names are replaced."""
    docs = docs.drop(copy, shuffle_key)
    by, steps, n = (free_name(docs, x) for x in ("source__", "steps__", "copies__"))
    rates = source_rates(docs, source, weights, total, temperature)
    rates = rates.select(F.col("source").alias(by), poisson_steps(F.col("rate")).alias(steps))
    ident = F.coalesce(F.col(key).cast("string"), F.lit(""))
    if rates.limit(MAX_BROADCAST + 1).count() <= MAX_BROADCAST:
        drawn = docs.join(F.broadcast(rates), F.col(source).eqNullSafe(F.col(by)))
    else:  # a null source is a key, too; a hot one is dealt to several partitions
        name = lambda c: F.to_json(F.struct(F.col(c).cast("string").alias("s")))
        at = free_name(docs, "at__")
        drawn = spread_join(docs.withColumn(at, name(source)), rates.withColumn(at, name(by)), at, key).drop(at)
    point = unit_hash(F.lit(str(seed)), ident)
    counted = drawn.withColumn(n, F.size(F.filter(steps, lambda c: c <= point))).where(F.col(n) > 0)
    out = counted.withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(n))))
    out = out.withColumn(shuffle_key, F.md5(F.concat_ws("|", F.lit(str(seed)), ident, F.col(copy).cast("string"))))
    return out.drop(by, steps, n).repartition(shuffle_key).sortWithinPartitions(shuffle_key)


ORACLE = f"""
with counts as (select source, count(*) as n from documents group by source),
     rates as (select source, n, sqrt(n::double) / (select sum(sqrt(n::double)) from counts) * (select sum(n)::double from counts) / n as rate from counts),
     chances as (select source, k, exp(-rate + k * ln(rate) - lgamma(k + 1)) as p from rates, generate_series(0, 200) as g(k)),
     steps as (select source, k, sum(p) over (partition by source order by k rows unbounded preceding) as c from chances),
     drawn as (select doc_id, source, text, ('0x' || substr(md5('{SEED}|' || doc_id::varchar), 1, 13))::bigint / 4503599627370496.0::double as u from documents),
     copies as (select d.doc_id, d.source, d.text, count(*) as n from drawn d join steps s on s.source is not distinct from d.source and s.c <= d.u group by all)
select doc_id, source, g.copy::int as copy, md5('{SEED}|' || doc_id::varchar || '|' || g.copy::varchar) as shuffle_key, text
from copies, generate_series(1, 40) as g(copy) where g.copy <= n
"""
