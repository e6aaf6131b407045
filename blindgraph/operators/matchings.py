"""Matchings: connected vertex sets of a ball with the query's label counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .candidates import Balls
from .package import EncryptedQuery

MEMBERS = "array<struct<label:int,v:bigint>>"


def enumerate_sets(cs: Balls, eq: EncryptedQuery, order: str | None = None) -> DataFrame:
    """(s, members, edge_mask, discovery_rank): members are (label, v) in slot order.

    Sets grow from the anchor level by level along ball edges while the query still wants the
    neighbour's label; a set found on several ways, or from several anchors, counts once.
    order="degree" numbers them with larger sets of degrees first, as a sequential search
    would meet them; else the rank is null.
    """
    need = F.create_map(*[F.lit(x) for pair in eq.quota.items() for x in pair])
    edges = cs.edges.select("s", F.col("a").alias("_from"), F.struct(F.col("b_label").alias("label"), F.col("b").alias("v")).alias("_next"))
    start = F.array(F.struct(F.lit(eq.root_label).alias("label"), F.col("s").alias("v"))).cast(MEMBERS)
    level = cs.vertices.where("v = s").select("s", start.alias("members"))
    for _ in range(eq.m - 1):
        grown = level.select("s", "members", F.explode("members.v").alias("_from")).join(edges, ["s", "_from"])
        fits = ~F.array_contains(F.col("members.v"), F.col("_next.v")) & (F.size(F.filter("members", lambda x: x["label"] == F.col("_next.label"))) < need[F.col("_next.label")])
        level = grown.where(fits).select("s", F.array_sort(F.array_append("members", F.col("_next"))).alias("members")).distinct()
    once = level.groupBy("members").agg(F.min("s").alias("s"))
    masked = edge_mask(once, cs, eq.m)
    if order == "degree":
        degree = cs.edges.groupBy("s", "a").agg(F.count("*").alias("degree"))
        weight = masked.select("s", "members", F.explode("members.v").alias("a")).join(degree, ["s", "a"]).groupBy("s", "members").agg(F.sum("degree").alias("weight"))
        ranked = weight.withColumn("discovery_rank", F.row_number().over(Window.orderBy(F.desc("weight"), "members")).cast("long"))
        return masked.join(ranked.select("s", "members", "discovery_rank"), ["s", "members"]).select("s", "members", "edge_mask", "discovery_rank")
    return masked.withColumn("discovery_rank", F.lit(None).cast("long"))


def edge_mask(sets: DataFrame, cs: Balls, m: int) -> DataFrame:
    """(s, members, edge_mask) of sets (s, members): edges inside the ball as bits."""
    placed = sets.select("s", "members", F.posexplode("members.v").alias("i", "a"))
    met = placed.join(cs.edges.select("s", "a", "b"), ["s", "a"]).withColumn("j", F.array_position(F.col("members.v"), F.col("b")) - 1).where("j > i")
    place = F.expr(f"cast(i * {m} - i * (i + 1) div 2 + (j - i - 1) as int)")
    return met.withColumn("_bit", place).groupBy("s", "members").agg(F.expr("bit_or(shiftleft(1L, _bit))").alias("edge_mask"))
