"""Mixing sources to target weights by Poisson replication, in DataFrame functions only.

A source's repetition rate is its target share of the characters over its actual share,
times the wanted size. Every document draws its number of copies by inverting the Poisson
distribution of that mean at a uniform number hashed from its id, is exploded by that number,
and the copies are shuffled over all partitions by a hash. A mean above `PART` is a sum of
equal parts, each drawn at a number of its own: sums of Poisson numbers are Poisson numbers, so
no rate is too large and the tables stay short.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import partitions, stored

PART = 1_000


def uniform(*parts: Column) -> Column:
    """A number in (0, 1) from the MD5 of the parts; any SQL engine can make the same."""
    text = F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("")) for p in parts])
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def _distribution(rate: Column) -> Column:
    """Cumulative Poisson probabilities at 0, 1, ... far beyond what a uniform number from 48
    bits can reach, built in logarithms so that large means do not underflow."""
    top = F.ceil(rate + 10 * F.sqrt(rate) + 30).cast("int")
    logs = F.aggregate(
        F.sequence(F.lit(1), top),
        F.struct((-rate).alias("log"), F.exp(-rate).alias("sum"), F.array(F.exp(-rate)).alias("all")),
        lambda a, k: F.struct((a["log"] + F.log(rate) - F.log(k.cast("double"))).alias("log"), (a["sum"] + F.exp(a["log"] + F.log(rate) - F.log(k.cast("double")))).alias("sum"), F.array_append(a["all"], a["sum"] + F.exp(a["log"] + F.log(rate) - F.log(k.cast("double")))).alias("all")),
        lambda a: a["all"],
    )
    return F.when(rate > 0, logs).otherwise(F.array(F.lit(1.0)))


def rates(docs: DataFrame, weights: dict[str, float] | None = None, power: float = 0.5, size: float = 1.0, text_col: str = "text", source_col: str = "source") -> DataFrame:
    """(source, rate): one row a source. Weights may be given for each source (a source
    without one gets 0); else they are the sources' characters to the given power. A null
    source is a source of its own, which no given weight names."""
    held = docs.groupBy(F.col(source_col).alias("source")).agg(F.sum(F.length(F.coalesce(F.col(text_col).cast("string"), F.lit("")))).alias("chars"))
    if weights:
        table = F.create_map(*[x for k, v in weights.items() for x in (F.lit(k), F.lit(float(v)))])
        held = held.withColumn("weight", F.coalesce(F.when(F.col("source").isNotNull(), table[F.col("source")]), F.lit(0.0)))
    else:
        held = held.withColumn("weight", F.pow(F.col("chars").cast("double"), F.lit(power)))
    held = stored(held)
    chars, weight = held.agg(F.coalesce(F.sum("chars"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0.0))).first()
    share = F.lit(float(size)) * F.col("weight") / F.lit(float(weight)) * F.lit(float(chars)) / F.col("chars")
    rate = F.when(F.col("chars") > 0, share).otherwise(F.lit(0.0)) if chars and weight else F.lit(0.0)
    return held.select("source", rate.alias("rate"))


def mix(
    docs: DataFrame,
    weights: dict[str, float] | None = None,
    power: float = 0.5,
    size: float = 1.0,
    seed: int = 17,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
) -> DataFrame:
    """docs' columns and `copy` (from 1) and `place`: rows drawn 0 or more times, then
    dealt over partitions and sorted in them by `place`, a hash of id, copy and seed.

    `size` is the wanted amount as a multiple of the characters given. Rates have no upper
    limit. A row without characters' source share draws nothing; rows with a null id share one draw, and rows that
    repeat draw alike; an empty table gives an empty result. Columns of docs named copy or
    place, or beginning with _mix_, are dropped.
    """
    taken = docs.select(*[c for c in docs.columns if c not in ("copy", "place") and not c.startswith("_mix_")])
    rate = rates(taken, weights, power, size, text_col, source_col).withColumn("_mix_parts", F.greatest(F.lit(1), F.ceil(F.col("rate") / PART)).cast("int"))
    table = rate.select(F.col("source").alias("_mix_source"), "_mix_parts", _distribution(F.col("rate") / F.col("_mix_parts")).alias("_mix_cdf"))
    joined = taken.join(table, F.col(source_col).eqNullSafe(F.col("_mix_source")))

    def draw(u: Column) -> Column:
        return F.size(F.filter("_mix_cdf", lambda c: c <= u))

    more = F.aggregate(F.sequence(F.lit(2), F.col("_mix_parts")), F.lit(0), lambda n, j: n + F.transform(F.array(uniform(F.lit(seed), F.col(id_col), j)), draw)[0])
    first = F.transform(F.array(uniform(F.lit(seed), F.col(id_col))), draw)[0]
    copies = first + F.when(F.col("_mix_parts") > 1, more).otherwise(0)
    many = joined.withColumn("_mix_n", copies).where("_mix_n > 0").select(*[F.col(f"`{c}`") for c in taken.columns], F.explode(F.sequence(F.lit(1), F.col("_mix_n"))).alias("copy"))
    placed = many.withColumn("place", F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.col("copy").cast("string")).cast("binary")))
    return placed.repartition(partitions(docs.sparkSession), "place").sortWithinPartitions("place", "copy")
