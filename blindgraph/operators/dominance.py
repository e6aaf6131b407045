"""Dominance pruning: in a ball a vertex may go if enough vertices of its label have all its
neighbours."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .candidates import Balls
from .package import EncryptedQuery


def classes(cs: Balls) -> DataFrame:
    """(ball, v, label, degree, rep, size, rank, clique): twin classes. Twins have the same
    label and, beside each other, the same neighbours; the class is named by its smallest
    vertex and rank counts within it from 1. Neighbourhoods are compared by two commutative
    64-bit hashes. No vertex has twins of both kinds."""
    key = [*cs.keys, "label"]
    seen = cs.edges.groupBy(*cs.keys, F.col("a").alias("v"), F.col("a_label").alias("label")).agg(
        F.count("*").alias("degree"), F.expr("bit_xor(xxhash64(b))").alias("o0"), F.expr("bit_xor(xxhash64(b, 1))").alias("o1")
    )
    seen = seen.withColumn("c0", F.col("o0").bitwiseXOR(F.xxhash64("v"))).withColumn("c1", F.col("o1").bitwiseXOR(F.expr("xxhash64(v, 1)")))
    for kind in "oc":
        same = Window.partitionBy(*key, f"{kind}0", f"{kind}1")
        seen = seen.withColumns({f"{kind}n": F.count("*").over(same), f"{kind}rep": F.min("v").over(same), f"{kind}rank": F.row_number().over(same.orderBy("v"))})
    closed = F.col("cn") > 1
    return seen.select(
        *cs.keys, "v", "label", "degree",
        F.when(closed, F.col("crep")).otherwise(F.col("orep")).alias("rep"), F.when(closed, F.col("cn")).otherwise(F.col("on")).alias("size"),
        F.when(closed, F.col("crank")).otherwise(F.col("orank")).alias("rank"), closed.alias("clique"),
    )


def class_pairs(cs: Balls, of: DataFrame) -> DataFrame:
    """(ball, low, high, adjacent) of representatives of different classes: every neighbour of
    low other than high is one of high.

    Whoever dominates low stands beside low's rarest neighbour, or is it; rarity is the number
    of representatives of low's label beside it. So a hub is looked through only where low has
    no other neighbour. Candidates of enough degree are then verified by counting."""
    k = list(cs.keys)
    reps = of.where("v = rep").select(*k, "v", "label", "degree")
    beside = cs.edges.select(*k, F.col("a").alias("v"), F.col("b").alias("c")).join(reps, [*k, "v"])  # v is a representative
    load = beside.groupBy(*k, "c", "label").agg(F.count("*").alias("load"))
    rare = beside.join(load, [*k, "c", "label"]).groupBy(*k, "v", "label", "degree").agg(F.min_by("c", F.struct("load", "c")).alias("c"))
    low = rare.select(*k, "c", "label", F.col("v").alias("low"), F.col("degree").alias("low_degree"))
    high = beside.select(*k, "c", "label", F.col("v").alias("high"), F.col("degree").alias("high_degree"))
    through = low.join(high, [*k, "c", "label"]).select(*k, "low", "high", "low_degree", "high_degree")
    touching = (
        beside.select(*k, "label", F.col("v").alias("low"), F.col("degree").alias("low_degree"), F.col("c").alias("high"))
        .join(reps.select(*k, "label", F.col("v").alias("high"), F.col("degree").alias("high_degree")), [*k, "label", "high"])
        .select(*k, "low", "high", "low_degree", "high_degree", F.lit(1).alias("adjacent"))
    )
    # vertices of equal degree that dominate are twins, hence of one class
    able = through.withColumn("adjacent", F.lit(0)).unionByName(touching).where("low != high and low_degree < high_degree")
    able = able.groupBy(*k, "low", "high", "low_degree").agg(F.max("adjacent").alias("adjacent"))
    each = able.join(cs.edges.select(*k, F.col("a").alias("low"), F.col("b").alias("c")), [*k, "low"])
    shared = each.join(cs.edges.select(*k, F.col("a").alias("high"), F.col("b").alias("c")), [*k, "high", "c"], "left_semi")
    counted = shared.groupBy(*k, "low", "high", "low_degree", "adjacent").agg(F.count("*").alias("shared"))
    lonely = able.where("low_degree = adjacent").withColumn("shared", F.lit(0).cast("long"))  # high is low's only neighbour
    return counted.unionByName(lonely.select(*counted.columns)).where("shared = low_degree - adjacent").select(*k, "low", "high", "adjacent").distinct()


def pairs(cs: Balls) -> DataFrame:
    """(s, low, high, kind): same-label pairs of a ball where every neighbour of low other
    than high is one of high. Of twins the one with the larger id is the higher."""
    k = list(cs.keys)
    of = classes(cs)
    named = of.select(*k, "v", "rep", "clique")
    between = class_pairs(cs, of)
    members = [named.select(*k, F.col("rep").alias(x), F.col("v").alias(f"{x}_v")) for x in ("low", "high")]
    apart = between.join(members[0], [*k, "low"]).join(members[1], [*k, "high"]).select(*k, F.col("low_v").alias("low"), F.col("high_v").alias("high"), (F.col("adjacent") == 1).alias("clique"))
    inside = named.select(*k, "rep", "clique", F.col("v").alias("low")).join(named.select(*k, "rep", F.col("v").alias("high")), [*k, "rep"]).where("low < high").select(*k, "low", "high", "clique")
    return apart.unionByName(inside).select(*k, "low", "high", F.when(F.col("clique"), "clique").otherwise("indep").alias("kind"))


def dominators(cs: Balls) -> DataFrame:
    """(ball, v, label, n): how many vertices dominate v, counted class by class, without
    making their pairs."""
    k = list(cs.keys)
    of = classes(cs)
    weight = of.where("v = rep").select(*k, F.col("v").alias("high"), F.col("size").alias("weight"))
    above = class_pairs(cs, of).join(weight, [*k, "high"]).groupBy(*k, F.col("low").alias("rep")).agg(F.sum("weight").alias("above"))
    return of.join(above, [*k, "rep"], "left").select(*k, "v", "label", (F.col("size") - F.col("rank") + F.coalesce("above", F.lit(0))).alias("n"))


def chains(cs: Balls) -> DataFrame:
    """(s, label, v, chain, rank): greedy chains, vertices of a label by rising (degree, id),
    each put on the first chain whose top it dominates, all pairs of a chain being adjacent
    or none. One ball is one group: hundreds of vertices."""

    def fold(ball: pd.DataFrame) -> pd.DataFrame:
        near: dict[int, set[int]] = {}
        label: dict[int, int] = {}
        for a, b, la in zip(ball["a"], ball["b"], ball["a_label"], strict=True):
            near.setdefault(a, set()).add(b)
            label[a] = la
        rows, made = [], {}
        for v in sorted(near, key=lambda v: (label[v], len(near[v]), v)):
            for n, chain in enumerate(made.setdefault(label[v], [])):
                top = chain["top"]
                touch = top in near[v]
                if near[top] - {v} <= near[v] - {top} and chain["clique"] in (None, touch):
                    chain["top"], chain["clique"], chain["size"] = v, touch, chain["size"] + 1
                    rows.append((label[v], v, n, chain["size"]))
                    break
            else:
                made[label[v]].append({"top": v, "clique": None, "size": 1})
                rows.append((label[v], v, len(made[label[v]]) - 1, 1))
        out = pd.DataFrame(rows, columns=["label", "v", "chain", "rank"])
        out.insert(0, "s", ball["s"].iloc[0])
        return out

    return cs.edges.select("s", "a", "b", "a_label").groupBy("s").applyInPandas(fold, "s long, label int, v long, chain int, rank int")


def dropped(cs: Balls, eq: EncryptedQuery, mode: str = "count") -> DataFrame:
    """(s, v) that may go. `count`: vertices with as many dominators as the query has vertices
    of the label. `chains`: all but the top so many of each chain. The anchor always stays."""
    need = F.create_map(*[F.lit(x) for pair in eq.quota.items() for x in pair])
    if mode == "count":
        return dominators(cs).where((F.col("n") >= need[F.col("label")]) & (F.col("v") != F.col("s"))).select("s", "v")
    if mode == "chains":
        back = F.row_number().over(Window.partitionBy("s", "label", "chain").orderBy(F.desc("rank")))
        return chains(cs).withColumn("back", back).where((F.col("back") > need[F.col("label")]) & (F.col("v") != F.col("s"))).select("s", "v")
    raise ValueError(f"mode {mode!r}")


def without(cs: Balls, gone: DataFrame) -> Balls:
    """The balls without the vertices gone(ball, v)."""
    k = list(cs.keys)
    kept = cs.vertices.join(gone, [*k, "v"], "left_anti")
    left, right = (kept.select(*k, F.col("v").alias(x)) for x in "ab")
    edges = cs.edges.join(left, [*k, "a"], "left_semi").join(right, [*k, "b"], "left_semi")
    return Balls(kept, edges.select(*k, "a", "b", "a_label", "b_label"), cs.keys)


def prune(cs: Balls, eq: EncryptedQuery, mode: str = "count") -> Balls:
    """The ball without what may go; the answer stays the same."""
    return without(cs, dropped(cs, eq, mode))
