"""SimHash near-duplicates: 64-bit fingerprints compared exactly in tiles.

A tile holds fingerprints whose four 16-bit quarters have the same population counts.
Two fingerprints that differ in r bits have quarter counts that differ by r at most in
sum, so tile pairs beyond the radius are skipped; the others are compared whole with
exclusive-or and bit counts. Equal fingerprints collapse to one beforehand, and a tile pair
returns a spanning forest of its links, never all pairs.
"""

from __future__ import annotations

import itertools
import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import connected_components, spread_labels, stored

QUARTERS = 4
WIDTH = 64 // QUARTERS
SPAN = WIDTH + 1  # population counts of one quarter: 0..16
TILE = 4096
PIECE = 1 << 22  # bytes of a text that are split into words at once

_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)
_CUT = re.compile(rb"[\x20\x09-\x0D]")


def _word_lists(text: bytes) -> Iterator[list[bytes]]:
    """Words of a text, a bounded piece at a time; bytes.lower and split know ASCII only."""
    at = 0
    while at < len(text):
        end = at + PIECE
        if end < len(text):
            cut = _CUT.search(text, end)
            end = cut.start() if cut else len(text)
        yield text[at:end].lower().split()
        at = end


def shingle_hashes(text: bytes | None, words: int = 3) -> Iterator[np.ndarray]:
    """XXH64 (seed 42) of every shingle, repeats included, a bounded piece at a time; fewer
    words than a shingle has make one shingle, no words none."""
    short, carry = True, []
    digest = xxhash.xxh64_intdigest
    for got in _word_lists(text or b""):
        w = carry + got
        if len(w) >= words:
            line = b" ".join(w)
            ends = list(itertools.accumulate(len(x) + 1 for x in w))
            starts = [0, *ends[: len(w) - words]]
            yield np.fromiter((digest(line[a : b - 1], 42) for a, b in zip(starts, ends[words - 1 :], strict=True)), np.uint64, len(starts))
            short, carry = False, w[len(w) - words + 1 :]
        else:
            carry = w
    if short and carry:
        yield np.array([digest(b" ".join(carry), 42)], np.uint64)


def votes(parts: Iterable[np.ndarray]) -> np.ndarray:
    """For each of 64 bits, how many more hashes have it set than not."""
    ones, n = np.zeros((8, 8), np.int64), 0
    for hashes in parts:
        octets = hashes.view(np.uint8).reshape(-1, 8)
        if len(hashes) < 400:
            ones += np.unpackbits(octets, axis=1, bitorder="little").sum(axis=0, dtype=np.int64).reshape(8, 8)
        else:
            for k in range(8):
                ones[k] += np.bincount(octets[:, k], minlength=256) @ _BITS
        n += len(hashes)
    return 2 * ones.reshape(64) - n


def majority(parts: Iterable[np.ndarray]) -> int:
    """Unsigned number whose bits are set where over half of the hashes have them set."""
    return int(np.packbits(votes(parts) > 0, bitorder="little").view(np.uint64)[0])


def fingerprint(text: bytes | None, words: int = 3) -> int:
    """Unsigned fingerprint: a bit is set if over half of the shingles' XXH64 (seed 42) have it."""
    return majority(shingle_hashes(text, words))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3) -> DataFrame:
    """(doc_id, fp): fp is the fingerprint's 64 bits as a signed long. A null text counts as
    empty and gets zero; null ids are kept."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.fromiter((fingerprint(x.as_py(), words) for x in b.column(1)), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("t")).mapInArrow(run, "doc_id long, fp long")


def _steps(radius: int) -> list[tuple[int, ...]]:
    """Differences of quarter counts within the radius, one of each opposite pair."""
    zero = (0,) * QUARTERS
    every = itertools.product(range(-radius, radius + 1), repeat=QUARTERS)
    return [d for d in every if sum(map(abs, d)) <= radius and d >= zero]


def tile_links(fps: DataFrame, radius: int = 3) -> DataFrame:
    """(x, y): a spanning forest, tile pair by tile pair, of the links between the distinct
    values of column fp that differ in at most `radius` bits."""
    counts = [F.bit_count(F.shiftrightunsigned("fp", WIDTH * k).bitwiseAND(F.lit((1 << WIDTH) - 1))) for k in range(QUARTERS)]
    code = sum((c * SPAN**k for k, c in enumerate(counts)), F.lit(0)).cast("int")
    coded = fps.select("fp", code.alias("cell"))
    # At most 17**4 = 83,521 rows whatever the input: small enough to broadcast, proven.
    sizes = stored(coded.groupBy("cell").agg(F.ceil(F.count("*") / TILE).cast("int").alias("chunks")))
    tiles = stored(
        coded.join(F.broadcast(sizes), "cell")
        .groupBy("cell", F.pmod(F.xxhash64("fp"), F.col("chunks")).cast("int").alias("chunk"))
        .agg(F.sort_array(F.collect_list("fp")).alias("fps"))
    )
    digit = [F.pmod(F.floor(F.col("cell") / SPAN**k), F.lit(SPAN)).cast("int") for k in range(QUARTERS)]
    step = F.explode(F.array([F.array([F.lit(x) for x in d]) for d in _steps(radius)]))
    inside = [(F.col("d")[k] + digit[k]).between(0, WIDTH) for k in range(QUARTERS)]
    other = F.col("cell") + sum((F.col("d")[k] * SPAN**k for k in range(QUARTERS)), F.lit(0))
    reach = (
        tiles.select("cell", "chunk", "fps", step.alias("d"))
        .where(inside[0] & inside[1] & inside[2] & inside[3])
        .select("cell", "chunk", F.col("fps").alias("left"), other.alias("cell2"))
        .join(F.broadcast(sizes.select(F.col("cell").alias("cell2"), "chunks")), "cell2")
        .select("*", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk2"))
        .where("cell2 != cell or chunk2 >= chunk")
    )
    pairs = reach.join(tiles.select(F.col("cell").alias("cell2"), F.col("chunk").alias("chunk2"), F.col("fps").alias("right")), ["cell2", "chunk2"])

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sides = []
            for k in (0, 1):
                col = b.column(k)
                sides.append((col.offsets.to_numpy(), col.values.to_numpy().view(np.uint64)))
            (la, lv), (ra, rv) = sides
            xs, ys = [], []
            for r in range(b.num_rows):
                x, y = lv[la[r] : la[r + 1]], rv[ra[r] : ra[r + 1]]
                label = None
                for s in range(0, len(x), 256):
                    near = np.bitwise_count(x[s : s + 256, None] ^ y[None, :]) <= radius
                    if near.any():
                        i, j = np.nonzero(near)
                        if label is None:
                            label = np.arange(len(x) + len(y))
                        spread_labels(label, i + s, j + len(x))
                if label is not None:
                    both = np.concatenate([x, y])
                    far = np.nonzero(both != both[label])[0]
                    xs.append(both[far])
                    ys.append(both[label[far]])
            x = np.concatenate(xs) if xs else np.zeros(0, np.uint64)
            y = np.concatenate(ys) if ys else np.zeros(0, np.uint64)
            yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(y.view(np.int64))], names=["x", "y"])

    return pairs.select("left", "right").mapInArrow(compare, "x long, y long")


def near_duplicates(docs: DataFrame, radius: int = 3, words: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint, component_id), one row per row of docs.

    Null or empty texts have fingerprint zero and link like any other; rows with a null id
    get a null component and link nothing; rows that repeat an id get their own
    fingerprints, and their component; an empty table gives an empty result. Other columns
    are ignored, whatever their names.
    """
    fps = stored(fingerprints(docs, id_col, text_col, words))
    reps = stored(fps.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("rep")))
    links = (
        tile_links(reps.select("fp"), radius).distinct()
        .join(reps.select(F.col("fp").alias("x"), F.col("rep").alias("a")), "x")
        .join(reps.select(F.col("fp").alias("y"), F.col("rep").alias("b")), "y")
    )
    classes = connected_components(links, "a", "b")
    of_fp = reps.join(classes, reps.rep == classes.node, "left").select("fp", F.coalesce("component", "rep").alias("component_id"))
    return fps.join(of_fp, "fp", "left").select(
        "doc_id",
        F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"),
        F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"),
    )
