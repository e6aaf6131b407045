"""Embedding near-duplicates by a pivot-permutation index.

A vector is described by its nearest reference points in order. Inverted lists, one a
pivot, hold the vectors that name it; two vectors become candidates where they share at
least two pivots, and candidates are verified by cosine in double precision. A pair is
looked at only under the first two pivots (by number) that it shares, so links are counted
once. A list of more than `TILE` vectors is divided by the second shared pivot, into lists of
pairs of pivots, of which there are a million times more than a list may hold; what is still
longer is cut into tiles that meet pairwise. A tile pair returns counts and a spanning forest,
never its pairs.

The reference points are a bounded sample: `pivots` vectors, the first by a hash of the
vector, 32 to 2,048 of them and about four times the square root of the number of vectors.
Every vector is indexed.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import connected_components, spread_labels, stored
from .vectors import cosines, matrix, usable_vectors

TILE = 2048
SLACK = 1e-9


def unit_rows(x: np.ndarray) -> np.ndarray:
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def prefixes(x: np.ndarray, points: np.ndarray, length: int) -> np.ndarray:
    """Numbers of each row's nearest reference points, nearest first."""
    few = min(length, len(points))
    out = np.empty((len(x), few), np.int32)
    for s in range(0, len(x), 4096):
        sim = unit_rows(x[s : s + 4096]) @ points.T
        top = np.argpartition(-sim, few - 1, axis=1)[:, :few]
        out[s : s + 4096] = np.take_along_axis(top, np.argsort(-np.take_along_axis(sim, top, axis=1), axis=1, kind="stable"), axis=1)
    return out


def list_links(pivot: int, x: np.ndarray, px: np.ndarray, y: np.ndarray, py: np.ndarray, same: bool, least: float, only: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Linked row pairs of two tiles of one inverted list, each pair under one second pivot,
    or the pairs under the second pivot `only`."""
    ux, uy = unit_rows(x), unit_rows(y)
    for second in np.intersect1d(px[px > pivot], py[py > pivot]) if only is None else [only]:
        a, b = np.nonzero((px == second).any(axis=1))[0], np.nonzero((py == second).any(axis=1))[0]
        for s in range(0, len(a), 512):
            i, j = np.nonzero(ux[a[s : s + 512]] @ uy[b].T >= least - SLACK)
            i, j = a[i + s], b[j]
            if same:
                i, j = i[i < j], j[i < j]
            for t in range(0, len(i), 1 << 17):
                u, v = i[t : t + (1 << 17)], j[t : t + (1 << 17)]
                sx, sy = px[u], py[v]
                shared = (sx[:, :, None] == sy[:, None, :]).any(axis=2) & (sx < second)
                first = shared.sum(axis=1) == 1  # only `pivot` comes before `second`
                u, v = u[first], v[first]
                fine = cosines(x, y, u, v) >= least
                if fine.any():
                    yield u[fine], v[fine]


def near_duplicates(
    vectors: DataFrame,
    least: float = 0.9,
    id_col: str = "vec_id",
    vec_col: str = "embedding",
    length: int = 12,
    pivots: int | None = None,
) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per distinct id.

    n_links counts the other vectors linked directly, component_id is the smallest id
    reachable, kept marks it. Vectors that are null, zero or not finite link with nothing,
    and only vectors of equal dimension are compared; an id that repeats counts once, with
    its largest usable vector; null ids are left out; an empty table gives an empty result.
    Identical vectors collapse to one representative before the search. Other columns are
    ignored, whatever their names.
    """
    spark = vectors.sparkSession
    # equal vectors are found by 128 bits of hash, so that no join carries vectors as its key
    same = F.struct(F.xxhash64("vec").alias("h0"), F.xxhash64(F.lit(1), "vec").alias("h1"))
    rows = stored(usable_vectors(vectors, id_col, vec_col).withColumn("same", same))
    reps = stored(rows.groupBy("same").agg(F.min("id").alias("rep"), F.count("*").alias("copies"), F.first("vec").alias("vec")))
    n = reps.count()
    want = pivots or max(32, min(2048, round(4 * math.sqrt(n))))
    sample = reps.orderBy("same.h0", "rep").select("vec").limit(want).toPandas()["vec"]
    points: dict[int, np.ndarray] = {}
    for d in sorted({len(v) for v in sample}):
        points[d] = unit_rows(np.array([v for v in sample if len(v) == d]))
    given = spark.sparkContext.broadcast(points)

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            dims = np.diff(b.column(2).offsets.to_numpy())
            named: list = [None] * b.num_rows
            for d in np.unique(dims):
                at = np.nonzero(dims == d)[0]
                # a dimension without a sampled point has one list of its own
                p = given.value.get(int(d), np.ones((1, d)))
                for r, row in zip(at, prefixes(matrix(b.column(2).take(pa.array(at))), p, length), strict=True):
                    named[r] = np.concatenate([[-1], row]) if len(p) < 2 else row
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(named, pa.list_(pa.int32()))], names=["rep", "copies", "vec", "named"])

    shape = "rep long, copies long, vec array<double>, named array<int>"
    described = stored(reps.select("rep", "copies", "vec").mapInArrow(describe, shape))
    # One row a dimension and pivot, or pair of pivots: 2,048 * 2,047 / 2 a dimension at most.
    dim, none = F.size("vec").alias("dim"), F.lit(None).cast("int")
    named_in = described.select(dim, F.explode("named").alias("pivot"))
    long_ = stored(named_in.groupBy("dim", "pivot").agg(F.count("*").alias("n")).where(F.col("n") > TILE).select("dim", "pivot", F.lit(True).alias("long")))
    lists = described.select(dim, F.explode("named").alias("pivot"), "rep", "copies", "vec", "named").join(F.broadcast(long_), ["dim", "pivot"], "left")
    seconds = F.when(F.col("long"), F.filter("named", lambda q: q > F.col("pivot"))).otherwise(F.array(none))
    lists = lists.withColumn("second", F.explode(seconds)).drop("long")
    counts = described.select(dim, F.explode("named").alias("pivot"), "named").join(F.broadcast(long_), ["dim", "pivot"], "left").withColumn("second", F.explode(seconds))
    sizes = stored(counts.groupBy("dim", "pivot", "second").agg(F.ceil(F.count("*") / TILE).alias("chunks")).where("chunks > 1"))
    tiled = (
        lists.join(sizes.withColumnRenamed("second", "_second"), (lists["dim"] == sizes["dim"]) & (lists["pivot"] == sizes["pivot"]) & lists["second"].eqNullSafe(F.col("_second")), "left")
        .select(lists["dim"], lists["pivot"], "second", F.coalesce("chunks", F.lit(1)).cast("long").alias("chunks"), "rep", "copies", "vec", "named")
        .withColumn("chunk", F.pmod(F.xxhash64("rep"), "chunks"))
        .withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
        .select("dim", "pivot", "second", F.least("chunk", "other").alias("low"), F.greatest("chunk", "other").alias("high"), "chunk", "rep", "copies", "vec", "named")
    )

    def verify(key: tuple, group: pa.Table) -> pa.Table:
        _, pivot, second, low, high = (v.as_py() for v in key)
        chunk = group["chunk"].to_numpy()
        rep, copies, x, named = group["rep"].to_numpy(), group["copies"].to_numpy(), matrix(group["vec"]), matrix(group["named"])
        a = np.nonzero(chunk == low)[0]
        b = a if low == high else np.nonzero(chunk == high)[0]
        links, label = np.zeros(len(rep), np.int64), np.arange(len(rep))
        for i, j in list_links(pivot, x[a], named[a], x[b], named[b], low == high, least, second):
            i, j = a[i], b[j]
            np.add.at(links, i, copies[j])
            np.add.at(links, j, copies[i])
            spread_labels(label, i, j)
        at = np.nonzero(links)[0]
        return pa.table([pa.array(rep[at]), pa.array(rep[label[at]]), pa.array(links[at])], names=["a", "b", "n"])

    found = stored(tiled.groupBy("dim", "pivot", "second", "low", "high").applyInArrow(verify, "a long, b long, n long"))
    linked = found.groupBy("a").agg(F.sum("n").alias("n"))
    classes = connected_components(found, "a", "b")
    of_rep = (
        reps.join(linked, reps.rep == linked.a, "left")
        .join(classes, reps.rep == classes.node, "left")
        .select("same", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n"), F.coalesce("component", "rep").alias("component"))
    )
    usable = rows.select("id", "same").join(of_rep, "same").select("id", "n", "component")
    ids = vectors.select(F.col(id_col).cast("long").alias("id")).where("id is not null").distinct()
    return ids.join(usable, "id", "left").select(
        F.col("id").alias("vec_id"),
        F.coalesce("n", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("component", "id").alias("component_id"),
        (F.coalesce("component", "id") == F.col("id")).alias("kept"),
    )
