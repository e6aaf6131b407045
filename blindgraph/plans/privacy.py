"""What a server could guess: counts of structures that fit what it has seen."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bounds, slots
from ..operators.graph import cut_lineage
from ..operators.shapes import permutation_table

__all__ = ["count_P", "count_S", "error_bound", "structures"]
error_bound = bounds.error_bound


def structures(spark: SparkSession, labels: tuple[int, ...]) -> DataFrame:
    """(mask, h0, h1, ...): every connected graph on the label slots with each vertex's
    height, by bit arithmetic over a range of masks; 2**(m(m-1)/2) rows before filtering."""
    m = len(labels)
    full = (1 << m) - 1
    one = F.lit(1).cast("long")
    df = spark.range(1 << (m * (m - 1) // 2)).withColumnRenamed("id", "mask")

    def near(i: int) -> Column:
        out = F.lit(0).cast("long")
        for j in range(m):
            if j != i:
                out = out.bitwiseOR(F.shiftleft(F.shiftright("mask", slots.bit(m, i, j)).bitwiseAND(one), j))
        return out

    df = df.withColumns({f"n{i}": near(i) for i in range(m)})
    df = df.withColumns({f"r{i}": F.lit(1 << i).cast("long") for i in range(m)}).withColumns({f"h{i}": F.lit(0) for i in range(m)})
    for step in range(1, m):
        def wider(i: int) -> Column:
            out = F.col(f"r{i}")
            for j in range(m):
                out = out.bitwiseOR(F.when(F.shiftright(f"r{i}", j).bitwiseAND(one) == 1, F.col(f"n{j}")).otherwise(F.lit(0)))
            return out

        df = df.withColumns({f"h{i}": F.when(F.col(f"r{i}") != full, F.lit(step)).otherwise(F.col(f"h{i}")) for i in range(m)})
        df = df.withColumns({f"r{i}": wider(i) for i in range(m)})
        if m > 4:  # else the steps' expressions would be put into each other, doubling every time
            df = cut_lineage(df)
    return df.where(F.col("r0") == full).select("mask", *[f"h{i}" for i in range(m)])


def _fits(labels: tuple[int, ...], root_label: int, h: int) -> Column:
    """The least height of 2 or more over all vertices is h, and a root of the label has it."""
    m = len(labels)
    least = F.array_min(F.filter(F.array(*[F.col(f"h{i}") for i in range(m)]), lambda x: x >= 2))
    roots = [F.col(f"h{i}") == h for i in range(m) if labels[i] == root_label]
    some = roots[0] if roots else F.lit(False)
    for r in roots[1:]:
        some = some | r
    return (least == h) & some


def count_P(spark: SparkSession, labels: tuple[int, ...], root_label: int, h: int, up_to_iso: bool = False) -> DataFrame:
    """One row, n: structures that would have produced this package; the chance to guess is
    1/n. up_to_iso counts isomorphic ones once."""
    labels = tuple(sorted(labels))
    kept = structures(spark, labels).where(_fits(labels, root_label, h)).select("mask")
    if up_to_iso:
        kept = _least(kept, permutation_table(spark, labels))
    return kept.agg(F.count("*").alias("n"))


def count_S(spark: SparkSession, codes: DataFrame, labels: tuple[int, ...], root_label: int, h: int) -> DataFrame:
    """One row, n: structures of count_P that map into some cached shape (column code), which
    is what an observed hit leaves."""
    labels = tuple(sorted(labels))
    perms = permutation_table(spark, labels)
    kept = structures(spark, labels).where(_fits(labels, root_label, h)).select(F.col("mask").alias("wanted"))
    shown = codes.select("code").distinct().crossJoin(F.broadcast(perms.select("bits"))).withColumn("mask", F.col("code")).select(F.expr(slots.PERMUTED_SQL).alias("shown")).distinct()
    return kept.join(F.broadcast(shown), F.col("wanted").bitwiseAND(F.col("shown")) == F.col("wanted"), "left_semi").agg(F.count("*").alias("n"))


def _least(masks: DataFrame, perms: DataFrame) -> DataFrame:
    each = masks.withColumn("orig", F.col("mask")).crossJoin(F.broadcast(perms.select("bits")))
    return each.groupBy("orig").agg(F.min(F.expr(slots.PERMUTED_SQL)).alias("mask")).select("mask").distinct()
