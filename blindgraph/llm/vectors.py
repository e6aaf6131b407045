"""Vectors as rows: validity, and cosine in double precision with one summation order."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def usable(vec: Column) -> Column:
    """Not null, not zero, and every component there and finite."""
    sound = F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(vec.isNotNull() & sound & F.exists(vec, lambda x: x != 0), F.lit(False))


def usable_vectors(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, vec): one usable vector per id; where an id repeats, the largest vector counts."""
    vec = F.col(vec_col).cast("array<double>")
    return df.select(F.col(id_col).cast("long").alias("id"), vec.alias("vec")).where(F.col("id").isNotNull() & usable(F.col("vec"))).groupBy("id").agg(F.max("vec").alias("vec"))


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Rows of a list column of equal lengths."""
    c = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = c.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(c), -1)


def dots(x: np.ndarray, y: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """x[i] . y[j], summed component by component from the first, as a plain loop would."""
    out = np.zeros(len(i))
    for k in range(x.shape[1]):
        out += x[i, k] * y[j, k]
    return out


def squares(x: np.ndarray) -> np.ndarray:
    out = np.zeros(len(x))
    for k in range(x.shape[1]):
        out += x[:, k] * x[:, k]
    return out


def cosines(x: np.ndarray, y: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Exact measure of pairs of rows, a bounded number at a time."""
    xx, yy, out = squares(x), squares(y), np.empty(len(i))
    xt, yt = np.asfortranarray(x), np.asfortranarray(y)
    for s in range(0, len(i), 1 << 18):
        a, b = i[s : s + (1 << 18)], j[s : s + (1 << 18)]
        out[s : s + (1 << 18)] = dots(xt, yt, a, b) / np.sqrt(xx[a] * yy[b])
    return np.clip(out, -1.0, 1.0)
