"""Shapes: matchings up to label-preserving isomorphism, and the cache of shapes seen."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import slots


def permutation_table(spark: SparkSession, labels: tuple[int, ...]) -> DataFrame:
    """(perm_id, perm, place, bits): every label-preserving slot permutation; place is its
    inverse, bits the gather list of edge bits. At most m! rows (40,320 at eight vertices),
    so it may be broadcast."""
    m = len(labels)
    rows = []
    for k, perm in enumerate(slots.permutations(labels)):
        place = [0] * m
        for i, x in enumerate(perm):
            place[x] = i
        rows.append((k, list(perm), place, slots.gather(m, perm)))
    return spark.createDataFrame(rows, "perm_id int, perm array<int>, place array<int>, bits array<int>")


def perm_code(masks: DataFrame, perms: DataFrame) -> DataFrame:
    """masks with `code`: the least edge mask over label-preserving permutations. Equal codes
    mean isomorphic matchings."""
    each = masks.select("edge_mask").distinct().crossJoin(F.broadcast(perms.select("bits")))
    code = each.withColumn("mask", F.col("edge_mask")).withColumn("code", F.expr(slots.PERMUTED_SQL)).groupBy("edge_mask").agg(F.min("code").alias("code"))
    return masks.join(code, "edge_mask")


def min_dfs_code(labels: tuple[int, ...], mask: int) -> str:
    """Least depth-first code: edges in discovery order as (from, to, labels), backward edges
    of a new vertex before forward ones, over all roots and orders."""
    m = len(labels)
    near = slots.neighbours(m, mask)
    total = mask.bit_count()
    best: list | None = None

    def grow(code: list, order: list[int], path: list[int]) -> None:
        nonlocal best
        if best is not None and code > best[: len(code)]:
            return
        if len(code) == total:
            if best is None or code < best:
                best = list(code)
            return
        at = {v: i for i, v in enumerate(order)}
        for depth in range(len(path) - 1, -1, -1):
            u = path[depth]
            fresh = [v for v in near[u] if v not in at]
            if not fresh:
                continue
            for v in fresh:
                back = sorted(at[w] for w in near[v] if w in at and w != u)
                step = [(at[u], len(order), labels[u], labels[v])] + [(len(order), w, labels[v], labels[order[w]]) for w in back]
                grow(code + step, [*order, v], [*path[: depth + 1], v])
            return

    for v in range(m):
        if labels[v] == min(labels):
            grow([], [v], [v])
    return f"{min(labels)}|" + ";".join(",".join(map(str, e)) for e in best or [])


def dfs_code_column(labels: tuple[int, ...]):
    """min_dfs_code as a vectorised function of distinct edge masks."""

    @F.pandas_udf("string")
    def code(masks: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for s in masks:
            yield s.map(lambda x: min_dfs_code(labels, int(x)))

    return code


def spanning_subgraphs(mask: int, m: int) -> list[int]:
    """Connected masks inside a mask, itself included."""
    out, sub = [], mask
    while sub:
        if slots.connected(m, sub):
            out.append(sub)
        sub = (sub - 1) & mask
    return out


def _contained(codes: DataFrame, perms: DataFrame) -> DataFrame:
    """(small, large): codes where some permutation of small lies inside large, not equal."""
    small = codes.select(F.col("code").alias("small")).crossJoin(F.broadcast(perms.select("bits"))).withColumn("mask", F.col("small")).withColumn("shown", F.expr(slots.PERMUTED_SQL)).select("small", "shown").distinct()
    large = codes.select(F.col("code").alias("large"))
    return small.join(large, (F.col("small") != F.col("large")) & (F.col("shown").bitwiseAND(F.col("large")) == F.col("shown"))).select("small", "large").distinct()


def cache(coded: DataFrame, perms: DataFrame, mode: str = "iso", delta: int = 5, m: int = 0, policy: str = "maximal") -> DataFrame:
    """(code): shapes that must be verified, of matchings with column code.

    off: every matching's code, repeats and all. iso: each code once. sub, for queries of at
    most delta vertices: also without codes that lie inside another one, since whatever maps
    into the smaller maps into the larger. policy="maximal" is the best that any order can
    do; "sequential" drops a code only if a containing one has a lower discovery rank.
    """
    if mode == "off":
        return coded.select("code")
    once = coded.groupBy("code").agg(F.min("discovery_rank").alias("rank"))
    if mode == "iso" or m > delta:
        return once.select("code")
    inside = _contained(once.select("code"), perms)
    if policy == "sequential":
        rank = once.select(F.col("code").alias("small"), F.col("rank").alias("small_rank"))
        other = once.select(F.col("code").alias("large"), F.col("rank").alias("large_rank"))
        inside = inside.join(rank, "small").join(other, "large").where("large_rank < small_rank")
    return once.select("code").join(inside.select(F.col("small").alias("code")).distinct(), "code", "left_anti")


def cache_by_dfs(coded: DataFrame, labels: tuple[int, ...]) -> DataFrame:
    """(code, dfs_code): the iso cache with the least depth-first code as its key, one code a
    key. Slower than permutations for few vertices, as it runs in Python over distinct codes."""
    keyed = coded.select("code").distinct().withColumn("dfs_code", dfs_code_column(labels)("code"))
    return keyed.groupBy("dfs_code").agg(F.min("code").alias("code")).select("code", "dfs_code")


def stored_codes(codes: DataFrame, hashed: bool = True) -> DataFrame:
    """(key): what a cache keeps; the hash is SHA-256, so that no two shapes meet by chance."""
    return codes.select(F.sha2(F.col("code").cast("string"), 256).alias("key") if hashed else F.col("code").cast("string").alias("key")).distinct()
