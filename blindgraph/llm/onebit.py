"""Nearest neighbours by randomly rotated one-bit codes.

A unit vector is rotated by a random orthogonal matrix and kept as the signs of its
components, packed, with one correction scalar: the inner product of the rotated vector with
its own sign vector. The sign vector's product with a rotated query, divided by that scalar,
estimates the cosine; the error stays within a bound that falls with the square root of the
dimension. Short vectors get several codes under different rotations, whose estimates are
averaged. A query is rotated and cut to small whole numbers, whose bit planes meet the packed
signs in ands and bit counts; what the cutting loses is part of the bound.

Codes and scalars are made once and stored. A first pass over them alone finds each query's
best candidates by estimate; their exact cosines give a value that the k-th nearest reaches at
least. A second pass reranks exactly only the vectors whose estimate and bound reach it.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import partitions, stored
from .vectors import cosines, matrix, usable_vectors

ROWS = 65_536  # vectors in a block, and queries in a block
BITS = 512  # bits of all codes of a short vector together
MOST = 8  # rotations
PLANES = 4  # bits of a query's component
STEP = 1 << 20  # query-vector pairs that are estimated at once


def rotation(dim: int, seed: int) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def rotations(dim: int, seed: int) -> list[np.ndarray]:
    return [rotation(dim, seed + k) for k in range(max(1, min(MOST, -(-BITS // dim))))]


def unit(x: np.ndarray) -> np.ndarray:
    """Rows of length one; scaled first, so that squares neither overflow nor vanish."""
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def encode(x: np.ndarray, turns: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Signs of the rotated unit vectors as numbers of 64 bits (row, rotation, number), and
    the correction scalars (row, rotation)."""
    u, words = unit(x), -(-x.shape[1] // 64)
    codes = np.zeros((len(x), len(turns), words * 8), np.uint8)
    scale = np.empty((len(x), len(turns)), np.float32)
    for k, turn in enumerate(turns):
        turned = u @ turn
        bits = np.packbits(turned > 0, axis=1, bitorder="little")
        codes[:, k, : bits.shape[1]] = bits
        scale[:, k] = np.abs(turned).sum(axis=1) / math.sqrt(x.shape[1])
    return codes.view(np.uint64), scale


class Asked:
    """Rotated queries as bit planes."""

    def __init__(self, q: np.ndarray, turns: list[np.ndarray]) -> None:
        u, self.dim = unit(q), q.shape[1]
        words, top = -(-self.dim // 64), (1 << PLANES) - 1
        self.planes = np.zeros((len(turns), PLANES, len(q), words * 8), np.uint8)
        self.low, self.step, self.sum = (np.empty((len(turns), len(q)), np.float32) for _ in range(3))
        for k, turn in enumerate(turns):
            t = u @ turn
            low = t.min(axis=1)
            step = np.maximum((t.max(axis=1) - low) / top, 1e-12)
            cut = np.rint((t - low[:, None]) / step[:, None]).astype(np.uint8)
            for p in range(PLANES):
                bits = np.packbits(cut >> p & 1, axis=1, bitorder="little")
                self.planes[k, p, :, : bits.shape[1]] = bits
            self.low[k], self.step[k], self.sum[k] = low, step, step * cut.sum(axis=1, dtype=np.int64) + low * self.dim
        self.planes = self.planes.view(np.uint64)

    def products(self, k: int, rows: np.ndarray | slice, codes: np.ndarray) -> np.ndarray:
        """Products of rotated queries with sign vectors, from bit counts; rows and codes (the
        numbers of rotation k) broadcast against each other."""
        ones = np.bitwise_count(codes).sum(axis=-1, dtype=np.float32)
        met = np.zeros(np.broadcast_shapes(self.planes[k, 0][rows].shape[:-1], codes.shape[:-1]), np.float32)
        for p in range(PLANES):
            plane = self.planes[k, p][rows]
            for w in range(codes.shape[-1]):
                met += np.bitwise_count(plane[..., w] & codes[..., w]).astype(np.float32) * np.float32(1 << p)
        return (2 * (self.step[k][rows] * met + self.low[k][rows] * ones) - self.sum[k][rows]) / np.float32(math.sqrt(self.dim))


def spread(scale: np.ndarray, step: np.ndarray, dim: int) -> np.ndarray:
    """Variance of one code's estimate: of the signs, and of cutting the query."""
    return ((1 - scale * scale).clip(0) / max(1, dim - 1) + step * step / 12) / (scale * scale)


def estimate(codes: np.ndarray, scale: np.ndarray, asked: Asked, i: np.ndarray, j: np.ndarray, z: float) -> tuple[np.ndarray, np.ndarray]:
    """Estimated cosines of query rows i and vector rows j from all codes, and error bounds."""
    total, var = np.zeros(len(i), np.float32), np.zeros(len(i), np.float32)
    for k in range(scale.shape[1]):
        total += asked.products(k, i, codes[j, k]) / scale[j, k]
        var += spread(scale[j, k], asked.step[k][i], asked.dim)
    n = scale.shape[1]
    return total / n, np.float32(z) * np.sqrt(var) / n


def _first_code(codes: np.ndarray, scale: np.ndarray, asked: Asked) -> Iterator[tuple[int, np.ndarray]]:
    """(first query row, estimates by the first code of some query rows and all vectors)."""
    rows = max(1, STEP // len(codes))
    for s in range(0, asked.planes.shape[2], rows):
        at = np.arange(s, min(s + rows, asked.planes.shape[2]))[:, None]
        yield s, asked.products(0, at, codes[None, :, 0]) / scale[None, :, 0]


def best_estimates(qid: np.ndarray, asked: Asked, vid: np.ndarray, codes: np.ndarray, scale: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, vector row, estimate): each query's k best others by all codes, among the
    16 k best by the first."""
    out = []
    for s, est in _first_code(codes, scale, asked):
        est[qid[s : s + len(est), None] == vid[None, :]] = -np.inf
        few = min(16 * k, est.shape[1])
        top = np.argpartition(-est, few - 1, axis=1)[:, :few]
        i, j = np.repeat(np.arange(len(est)), few), top.ravel()
        fine = ~np.isneginf(est[i, j])
        i, j = i[fine] + s, j[fine]
        whole, _ = estimate(codes, scale, asked, i, j, 0)
        order = np.lexsort((-whole, i))
        i, j, whole = i[order], j[order], whole[order]
        top = np.arange(len(i)) - np.searchsorted(i, i) < k
        out.append((i[top], j[top], whole[top]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def survivors(qid: np.ndarray, asked: Asked, vid: np.ndarray, codes: np.ndarray, scale: np.ndarray, least: np.ndarray, z: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(query row, vector row) of others whose estimates, by the first code and then by all,
    may reach the query's `least` within the bound."""
    dim = asked.dim
    for s, est in _first_code(codes, scale, asked):
        at = slice(s, s + len(est))
        bound = np.float32(z) * np.sqrt(spread(scale[None, :, 0], asked.step[0][at, None], dim))
        i, j = np.nonzero((est + bound >= least[at, None]) & (qid[at, None] != vid[None, :]))
        i += s
        whole, bound = estimate(codes, scale, asked, i, j, z)
        fine = whole + bound >= least[i]
        yield i[fine], j[fine]


def _numbers(n: int) -> Column:
    return F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))


def _codes(t: pa.Table, dim: int) -> tuple[np.ndarray, np.ndarray]:
    scale = matrix(t["scale"])
    return matrix(t["code"]).view(np.uint64).reshape(t.num_rows, scale.shape[1], -1), scale


def coded(rows: DataFrame, seed: int) -> DataFrame:
    """(id, dim, vec, code, scale) of rows (id, vec)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        turns: dict[int, list[np.ndarray]] = {}
        for b in batches:
            dims = np.diff(b.column(1).offsets.to_numpy())
            for d in np.unique(dims):
                own = b.take(pa.array(np.nonzero(dims == d)[0]))
                code, scale = encode(matrix(own.column(1)), turns.setdefault(int(d), rotations(int(d), seed)))
                lists = [pa.array(list(x.reshape(len(x), -1)), t) for x, t in ((code.view(np.int64), pa.list_(pa.int64())), (scale, pa.list_(pa.float32())))]
                yield pa.RecordBatch.from_arrays([own.column(0), pa.array(np.full(own.num_rows, d, np.int32)), own.column(1), *lists], names=["id", "dim", "vec", "code", "scale"])

    return rows.select("id", "vec").mapInArrow(run, "id long, dim int, vec array<double>, code array<long>, scale array<float>")


def search(
    vectors: DataFrame,
    is_query: Column,
    k: int = 5,
    id_col: str = "vec_id",
    vec_col: str = "embedding",
    z: float = 3.5,
    seed: int = 7,
) -> DataFrame:
    """(query_id, rank, vec_id, score, reranked): the k nearest by cosine for the rows where
    `is_query` (an expression on column id) holds, against every other row of the same
    dimension. `reranked` says how many vectors the query met exactly in the second pass.

    Blocks of vectors meet blocks of queries; a block pair gives k rows a query at most. Only
    codes (96 bytes a vector of up to 64 components) take part in the first pass; the second
    reads a vector once for 65,536 queries. Null, zero or non-finite vectors and null ids take
    no part; an id that repeats counts once, with its largest vector; ties go to the smaller
    id; fewer candidates give fewer rows; an empty table gives none. Other columns are
    ignored, whatever their names.
    """
    spark = vectors.sparkSession
    data = stored(coded(usable_vectors(vectors, id_col, vec_col), seed))
    asked = stored(data.where(is_query).select("dim", "id", "vec"))
    n, n_asked = data.count(), asked.count()
    blocks, q_blocks = max(1, min(n, max(partitions(spark), math.ceil(n / ROWS)))), max(1, math.ceil(n_asked / ROWS))
    h = F.xxhash64("id")
    ask = asked.select("dim", F.explode(_numbers(blocks)).alias("block"), F.pmod(h, F.lit(q_blocks)).alias("q_block"), "id", "vec")
    held = data.select("dim", F.pmod(h, F.lit(blocks)).alias("block"), F.explode(_numbers(q_blocks)).alias("q_block"), "id", "code", "scale", "vec")
    key = ["dim", "block", "q_block"]

    def first(left: pa.Table, right: pa.Table) -> pa.Table:
        found = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.float32))
        if left.num_rows and right.num_rows:
            qid, vid, q = left["id"].to_numpy(), right["id"].to_numpy(), matrix(left["vec"])
            i, j, est = best_estimates(qid, Asked(q, rotations(q.shape[1], seed)), vid, *_codes(right, q.shape[1]), k)
            found = (qid[i], vid[j], est)
        return pa.table([pa.array(x) for x in found], names=["query_id", "vec_id", "est"])

    def second(left: pa.Table, right: pa.Table) -> pa.Table:
        found = ([], [], [], [])
        if left.num_rows and right.num_rows:
            qid, vid, q, x = left["id"].to_numpy(), right["id"].to_numpy(), matrix(left["vec"]), matrix(right["vec"])
            rows = list(survivors(qid, Asked(q, rotations(q.shape[1], seed)), vid, *_codes(right, q.shape[1]), left["least"].to_numpy().astype(np.float32), z))
            i, j = (np.concatenate(c) for c in zip(*rows, strict=True))
            exact = cosines(q, x, i, j)
            order = np.lexsort((vid[j], -exact, i))
            i, j, exact = i[order], j[order], exact[order]
            met = np.bincount(i, minlength=len(q))
            top = np.arange(len(i)) - np.searchsorted(i, i) < k
            i, j, exact = i[top], j[top], exact[top]
            found = (qid[i], vid[j], exact, np.where(np.diff(i, prepend=-1) > 0, met[i], 0))
        return pa.table([pa.array(c, t) for c, t in zip(found, (pa.int64(), pa.int64(), pa.float64(), pa.int64()), strict=True)], names=["query_id", "vec_id", "score", "met"])

    codes = held.select("dim", "block", "q_block", "id", "code", "scale")
    near = ask.groupBy(*key).cogroup(codes.groupBy(*key)).applyInArrow(first, "query_id long, vec_id long, est float")
    best = Window.partitionBy("query_id").orderBy(F.desc("est"), "vec_id")
    few = near.withColumn("place", F.row_number().over(best)).where(F.col("place") <= k).select("query_id", F.col("vec_id").alias("id"))
    pairs = few.join(data.select("id", "vec"), "id").join(asked.select(F.col("id").alias("query_id"), F.col("vec").alias("q")), "query_id")

    def dot(x: str, y: str) -> Column:
        return F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0.0), lambda t, p: t + p)

    exact = pairs.select("query_id", F.try_divide(dot("q", "vec"), F.sqrt(dot("q", "q") * dot("vec", "vec"))).alias("cos"))
    # fewer than k candidates, or products out of range: everything is reranked
    sound = (F.count_if(~F.isnan("cos")) >= k) & ~F.isnan(F.max("cos"))
    least = exact.groupBy("query_id").agg(F.when(sound, F.min("cos") - 1e-6).otherwise(-2.0).alias("least"))
    known = stored(asked.join(least.withColumnRenamed("query_id", "id"), "id", "left").select("id", F.coalesce("least", F.lit(-2.0)).alias("least")))
    again = ask.join(known, "id").select(*key, "id", "vec", "least")
    found = again.groupBy(*key).cogroup(held.groupBy(*key)).applyInArrow(second, "query_id long, vec_id long, score double, met long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    place = found.withColumns({"rank": F.row_number().over(order), "reranked": F.sum("met").over(Window.partitionBy("query_id"))}).where(F.col("rank") <= k)
    return place.select("query_id", "rank", "vec_id", "score", "reranked")
