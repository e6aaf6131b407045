"""Modular arithmetic over big integers in binary columns (big-endian), and small moduli."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import functions as F


def to_bytes(value: int, width: int) -> bytes:
    return value.to_bytes(width, "big")


def from_bytes(value: bytes) -> int:
    return int.from_bytes(value, "big")


def mod_product(modulus: int):
    """Grouped product of a long column, modulo a small number."""

    @F.pandas_udf("long")
    def product(values: pd.Series) -> int:
        out = 1
        for v in values:
            out = out * int(v) % modulus
        return out

    return product


def mod_sum(modulus: int):
    """Grouped sum of a long column, modulo a small number."""

    @F.pandas_udf("long")
    def total(values: pd.Series) -> int:
        return int(sum(int(v) for v in values) % modulus)

    return total


def popcount():
    """Set bits of a long column, as a vectorised function."""

    @F.pandas_udf("int")
    def count(values: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for v in values:
            yield v.map(lambda x: int(x).bit_count()).astype("int32")

    return count
