"""Mappings of query slots into shapes, without those that twins repeat."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import slots


def twin(labels: tuple[int, ...], i: int, j: int) -> Column:
    """Whether slots i and j of column code are twins: exchanging them changes no edge."""
    m = len(labels)
    perm = list(range(m))
    perm[i], perm[j] = j, i
    moved = F.lit(0).cast("long")
    for p, b in enumerate(slots.gather(m, perm)):
        moved = moved.bitwiseOR(F.shiftleft(F.shiftright("code", b).bitwiseAND(F.lit(1).cast("long")), p))
    return moved == F.col("code")


def enumerate_mappings(codes: DataFrame, perms: DataFrame, labels: tuple[int, ...], use_twins: bool = True) -> DataFrame:
    """(code, perm_id, mapped_mask): each label-preserving assignment of the query's slots to
    a shape's, with the shape's edges read in the query's order. With use_twins only the
    assignments where query slots rise along with the twins they take."""
    same = [(i, j) for i, j in slots.pairs(len(labels)) if labels[i] == labels[j]]
    shapes = codes
    if use_twins and same:
        twins = F.array(*[F.when(twin(labels, i, j), F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"))) for i, j in same])
        shapes = codes.withColumn("twins", F.filter(twins, lambda x: x.isNotNull()))
    each = shapes.crossJoin(F.broadcast(perms.select("perm_id", "place", "bits")))
    if use_twins and same:
        each = each.where(F.forall("twins", lambda t: F.col("place")[t["i"]] < F.col("place")[t["j"]]))
    return each.withColumn("mask", F.col("code")).select("code", "perm_id", F.expr(slots.PERMUTED_SQL).alias("mapped_mask"))


def violations(query_mask: int, mapped: str = "mapped_mask") -> Column:
    """Query edges that fall on missing edges; needs the plain query, so only oracles use it."""
    return F.bit_count(F.bitwise_not(F.col(mapped)).bitwiseAND(F.lit(query_mask).cast("long")))
