"""Balls: label-restricted induced subgraphs round each vertex of the root label."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import LabeledGraph, cut_lineage
from .package import EncryptedQuery

SATURATED = 10**37


@dataclass(frozen=True)
class Balls:
    """vertices(s, v, label, hop) and edges(s, a, b, a_label, b_label), both directions. `keys`
    are the columns that name a ball."""

    vertices: DataFrame
    edges: DataFrame
    keys: tuple[str, ...] = ("s",)

    def materialized(self) -> Balls:
        """The same balls with their lineage cut: later stages use them many times."""
        return Balls(cut_lineage(self.vertices), cut_lineage(self.edges), self.keys)


def anchors(graph: LabeledGraph, eq: EncryptedQuery) -> DataFrame:
    return graph.vertices.where(F.col("label") == eq.root_label).select(F.col("id").alias("s"))


def reach(graph: LabeledGraph, eq: EncryptedQuery, seeds: DataFrame | None = None) -> DataFrame:
    """(s, v, label, hop): what each anchor reaches within the height along labels of the
    query, with the least distance inside that restriction. One join with the edges a hop;
    partial minima cut each shuffle."""
    edges = graph.restricted(list(eq.quota)).select("src", "dst", "dst_label")
    start = seeds if seeds is not None else anchors(graph, eq)
    reached = start.select("s", F.col("s").alias("v"), F.lit(eq.root_label).alias("label"), F.lit(0).alias("hop"))
    for hop in range(eq.height):
        front = reached.where(F.col("hop") == hop).select("s", F.col("v").alias("src"))
        step = front.join(edges, "src").select("s", F.col("dst").alias("v"), F.col("dst_label").alias("label"), F.lit(hop + 1).alias("hop"))
        reached = reached.unionByName(step).groupBy("s", "v").agg(F.first("label").alias("label"), F.min("hop").alias("hop"))
    return reached


def _enough(eq: EncryptedQuery) -> list[Column]:
    return [F.count_if(F.col("label") == label) >= n for label, n in eq.quota.items()]


def quota_counts(reached: DataFrame, eq: EncryptedQuery) -> DataFrame:
    """(s, label, n, need, ok) for every anchor and label of the query that it reaches."""
    need = F.create_map(*[F.lit(x) for pair in eq.quota.items() for x in pair])
    counts = reached.groupBy("s", "label").agg(F.count("*").alias("n"))
    return counts.withColumn("need", need[F.col("label")]).withColumn("ok", F.col("n") >= F.col("need"))


def balls(graph: LabeledGraph, eq: EncryptedQuery, quota: str = "reject", seeds: DataFrame | None = None) -> Balls:
    """Induced subgraphs of what is reached. `reject` drops a ball in which any label is too
    rare; `strip` drops the vertices of such labels instead. Either way no match is lost."""
    reached = cut_lineage(reach(graph, eq, seeds))
    if quota == "reject":
        checks = _enough(eq)
        every = checks[0]
        for c in checks[1:]:
            every = every & c
        full = reached.groupBy("s").agg(every.alias("ok")).where("ok").select("s")
        kept = reached.join(full, "s", "left_semi")
    elif quota == "strip":
        full = quota_counts(reached, eq).where("ok").select("s", "label")
        kept = reached.join(full, ["s", "label"], "left_semi")
    else:
        raise ValueError(f"quota {quota!r}")
    return Balls(kept, induced(kept, graph, eq))


def induced(kept: DataFrame, graph: LabeledGraph, eq: EncryptedQuery) -> DataFrame:
    edges = graph.restricted(list(eq.quota))
    out = kept.select("s", F.col("v").alias("src")).join(edges, "src").select("s", F.col("src").alias("a"), F.col("dst").alias("b"), F.col("src_label").alias("a_label"), F.col("dst_label").alias("b_label"))
    return out.join(kept.select("s", F.col("v").alias("b")), ["s", "b"], "left_semi").select("s", "a", "b", "a_label", "b_label")


def bound(vertices: DataFrame, eq: EncryptedQuery) -> DataFrame:
    """(s, bound): upper bound on a ball's mappings, the product over labels of the number of
    ordered choices; exact up to 10**37, where it stays."""
    held = vertices.groupBy("s").agg(*[F.count_if(F.col("label") == label).alias(f"n{k}") for k, label in enumerate(eq.quota)])
    most = F.lit(str(SATURATED)).cast("decimal(38,0)")
    held = held.withColumn("_product", F.lit(1).cast("decimal(38,0)"))
    for k, need in enumerate(eq.quota.values()):
        for i in range(need):
            factor = F.greatest(F.lit(0).cast("long"), F.col(f"n{k}") - i)
            room = F.floor(F.lit(float(SATURATED)) / F.greatest(factor, F.lit(1)).cast("double"))
            over = F.col("_product").cast("double") > room
            held = held.withColumn("_product", F.when(over, most).otherwise((F.when(over, F.lit(0)).otherwise(F.col("_product")) * factor).cast("decimal(38,0)")))
    return held.select("s", F.col("_product").alias("bound"))


def split_overflow(cs: Balls, eq: EncryptedQuery, limit: int = 100_000) -> tuple[Balls, Balls]:
    """Balls to run here, and balls to ship to the client for plain matching."""
    large = bound(cs.vertices, eq).where(F.col("bound") > limit).select("s")
    run = Balls(cs.vertices.join(large, "s", "left_anti"), cs.edges.join(large, "s", "left_anti"))
    return run, Balls(cs.vertices.join(large, "s", "left_semi"), cs.edges.join(large, "s", "left_semi"))
