"""Verification without sight of the query: ciphertexts combined along mappings.

Scheme A adds in a mapping and multiplies over mappings; scheme B multiplies in a mapping and
adds over mappings. For a slot pair that falls on a missing edge the query's cell enters, for
one on an edge the filler. Python's integers do the arithmetic, a partition at a time; tables
of partial results for eight bits of a mask at once save most operations.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .package import EncryptedQuery

MESSAGE = "msg_id string, scheme string, value binary, factors int, packed int"


def tables(cells: tuple[int, ...], filler: int, p: int, product: bool) -> list[list[int]]:
    """For each eight bits of a mask, the partial sum or product of all 256 values."""
    out = []
    for at in range(0, len(cells), 8):
        part = cells[at : at + 8]
        made = [1 if product else 0]
        for k, cell in enumerate(part):
            # doubling: bit k of the index set means an edge, so the filler enters
            free = [x * cell % p if product else x + cell for x in made]
            edge = [x * filler % p if product else x + filler for x in made]
            made = free + edge
            assert len(made) == 2 << k
        out.append(made)
    return out


def one(mask: int, parts: list[list[int]], p: int, product: bool) -> int:
    """The combined ciphertext of one mapping."""
    r = 1 if product else 0
    for part in parts:
        x = part[mask & (len(part) - 1)]
        r = r * x % p if product else r + x
        mask >>= 8
    return r % p


def number(mapped: DataFrame, *keys: str) -> DataFrame:
    """mapped with `place`, a running number (within the keys) that does not depend on
    partitions: numbers run within a code; codes, which are few, are counted and set off."""
    within = Window.partitionBy(*keys, "code").orderBy("perm_id")
    upto = (Window.partitionBy(*keys) if keys else Window).orderBy("code").rowsBetween(Window.unboundedPreceding, -1)
    own = mapped.withColumn("at", F.row_number().over(within) - 1)
    before = mapped.groupBy(*keys, "code").agg(F.count("*").alias("n")).select(*keys, "code", F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("before"))
    return own.join(before, [*keys, "code"]).withColumn("place", F.col("before") + F.col("at")).drop("at", "before")


def packed(masks: list[int], parts: list[list[int]], p: int, product: bool) -> int:
    """The combined ciphertext of one message's mappings."""
    r = 0 if product else 1
    for mask in masks:
        x = one(mask, parts, p, product)
        r = (r + x if product else r * x) % p
    return r


def verify(mapped: DataFrame, eq: EncryptedQuery) -> DataFrame:
    """(msg_id, scheme, value, factors, packed): messages of eq.pack consecutive mappings each,
    the last one shorter. Mappings are numbered over all partitions, so that the messages sent
    are as many as the mappings need. factors counts the ciphertexts multiplied, so that a
    short last message reads rightly."""
    product = eq.scheme == "B"
    dealt = number(mapped).withColumn("msg", F.floor(F.col("place") / eq.pack)).groupBy("msg").agg(F.collect_list("mapped_mask").alias("masks"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = tables(eq.cells, eq.filler, eq.p, product)
        for b in batches:
            rows = []
            for msg, masks in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                value = packed(masks, parts, eq.p, product).to_bytes(eq.width, "big")
                rows.append((f"{eq.qid}-{msg}", eq.scheme, value, len(eq.cells) if product else len(masks), len(masks)))
            if rows:
                yield _batch(rows)

    return dealt.select("msg", "masks").mapInArrow(run, MESSAGE)


def verify_zero(mapped: DataFrame, eq: EncryptedQuery) -> DataFrame:
    if eq.scheme != "A":
        raise ValueError("the query is not encoded for sums in products")
    return verify(mapped, eq)


def verify_nonzero(mapped: DataFrame, eq: EncryptedQuery) -> DataFrame:
    if eq.scheme != "B":
        raise ValueError("the query is not encoded for products in sums")
    return verify(mapped, eq)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    ids, schemes, values, factors, packed = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(schemes), pa.array(values, pa.binary()), pa.array(factors, pa.int32()), pa.array(packed, pa.int32())], names=["msg_id", "scheme", "value", "factors", "packed"])
