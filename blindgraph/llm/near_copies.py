"""Near copies: SimHash candidates in tiles, each link verified on word shingles.

Fingerprints alone either miss near copies (small radius) or link strangers (large radius).
Here the radius is wide and a link counts only where the sets of shingles have the wanted
Jaccard similarity. Fingerprints are of the sets, repeats left out, and may be longer than 64
bits: two sets of similarity 0.8 differ in 15 % of the bits on average (19 % at worst, in
sets of four and five), so at 256 bits a radius of 72 lies 5.9 (3.9) standard deviations
above, while strangers differ in about 128.

At such a radius population counts skip no tile, and comparing all tiles would be quadratic.
So nodes meet in cells that their fingerprints choose. A bit of a fingerprint is the sign of a
vote among the shingles, and the strongest votes are the ones that near copies share: the 256
votes are turned (signs by chance, then a Hadamard transform) `TURNS` times, and of each 64
turned votes the place and sign of the strongest count. Two such make a cell, one of 16,384 of
its kind, and there are `CELLS` kinds. A cell of up to TILE nodes is one tile; a larger one is
cut into tiles by sizes and a hash, and only tiles whose sizes can be similar meet. Tiles are
compared whole, with exclusive-or and bit counts.

Cells alone would leave out the few similar pairs that share none. So nodes also meet by
prefixes: with all shingles in one order, two sets of similarity t share one of the first
n - ceil(t * n) + 1 of their n shingles, whatever the order. It goes by how often a shingle's
bucket is hit in the whole table, so that what many texts share comes last; the counts only
decide how long the lists are.

Nothing emits pairs. A tile gives a spanning forest of its candidates; the candidates'
components bring each node's shingles together once, and within a component links are
verified, nearest first, between nodes not linked yet. A component with more than PIECE
shingles is cut: first its pieces are verified alone, then the largest classes of the pieces
against each other, and in the end the nodes outside the component's largest class against
all others.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import connected_components, discard, partitions, release_shuffles, spread_labels, stored
from .simhash import shingle_hashes, votes

TILE = 16_384
PIECE = 2_000_000  # shingles of a component that one task may hold
VOTES = 256  # bits whose votes choose the cells
STRONGEST = 64  # turned votes of which the strongest counts
TURNS = 16
CELLS = TURNS * VOTES // STRONGEST // 2
SIGNS = np.random.default_rng(42).choice(np.array([-1, 1], np.float32), (TURNS, VOTES))
ROWS = 64
SMALL = 32  # groups up to this size are compared together
NEAREST = 4  # candidates a node that are verified before the others
ENVOYS = 8  # nodes by which the largest class of a piece meets those of other pieces
LISTED = 100_000  # rows of a table that may be broadcast
BUCKETS, PART = 1 << 20, 1 << 16  # of shingles that are counted together, and of them in a row
BITSET = 64 << 20  # bytes of bit sets that verification may hold at once


def mixed(hashes: np.ndarray, k: int) -> np.ndarray:
    """The hashes mixed anew, a bijection for each k; k = 0 leaves them as they are."""
    if not k:
        return hashes
    h = hashes + np.uint64(k * 0x9E3779B97F4A7C15 % 2**64)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        h = (h ^ (h >> np.uint64(shift))) * np.uint64(factor)
    return h ^ (h >> np.uint64(31))


def wide_votes(hashes: np.ndarray, bits: int) -> np.ndarray:
    """Votes on each bit: the first 64 by the hashes as they are, each other 64 by them mixed."""
    return np.concatenate([votes([mixed(hashes, k)]) for k in range(bits // 64)])


def wide_fingerprints(cast: np.ndarray) -> np.ndarray:
    """Rows of votes to rows of numbers of 64 bits."""
    return np.packbits(cast > 0, axis=1, bitorder="little").view(np.uint64)


def strongest(cast: np.ndarray) -> np.ndarray:
    """Rows of VOTES votes to rows of CELLS cells, numbers of 14 bits."""
    out = np.zeros((len(cast), CELLS), np.int16)
    for s in range(0, len(cast), ROWS):
        x = cast[s : s + ROWS, None, :].astype(np.float32) * SIGNS
        n, half = len(x), 1
        while half < VOTES:
            x = x.reshape(n, TURNS, -1, 2, half)
            x = np.stack([x[:, :, :, 0] + x[:, :, :, 1], x[:, :, :, 0] - x[:, :, :, 1]], axis=3)
            half *= 2
        x = x.reshape(n, 2 * CELLS, STRONGEST)
        place = np.abs(x).argmax(axis=2)
        which = 2 * place + (np.take_along_axis(x, place[:, :, None], 2)[:, :, 0] < 0)
        out[s : s + ROWS] = which[:, ::2] * 2 * STRONGEST + which[:, 1::2]
    return out


def _shingles(text: bytes | None, words: int) -> np.ndarray:
    return np.unique(np.concatenate([*shingle_hashes(text, words), np.zeros(0, np.uint64)]))


def bucket_counts(texts: DataFrame, words: int) -> np.ndarray:
    """How many distinct shingles of all texts fall into each of BUCKETS buckets. Tasks send their
    sums, and the client takes BUCKETS numbers."""

    def parts(held: np.ndarray) -> Iterator[pa.RecordBatch]:
        for k in range(0, BUCKETS, PART):
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([held[k : k + PART].tobytes()], pa.binary())], names=["k", "counts"])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(BUCKETS, np.int64)
        for b in batches:
            for x in b.column(0):
                np.add.at(held, (_shingles(x.as_py(), words) % np.uint64(BUCKETS)).astype(np.int64), 1)
        yield from parts(held)

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for b in batches:
            for k, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                held[k] = held.get(k, 0) + np.frombuffer(x.as_py(), np.int64)
        for k, x in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([x.tobytes()], pa.binary())], names=["k", "counts"])

    each = texts.select(F.col("text").cast("binary")).mapInArrow(count, "k int, counts binary")
    out = np.zeros(BUCKETS, np.int64)
    for r in each.repartition(BUCKETS // PART, "k").mapInArrow(add, "k int, counts binary").collect():
        out[r["k"] : r["k"] + PART] = np.frombuffer(r["counts"], np.int64)
    return out


def prefix(every: np.ndarray, counts: np.ndarray, least: float) -> np.ndarray:
    """The shingles of a set of which every set with the similarity shares one."""
    n = len(every)
    rank = np.lexsort((every, counts[(every % np.uint64(len(counts))).astype(np.int64)]))
    return every[rank[: n - math.ceil(least * n - 1e-9) + 1]]


def profiles(docs: DataFrame, words: int, id_col: str = "doc_id", text_col: str = "text", bits: int = 64, counts: np.ndarray | None = None, least: float = 1.0) -> DataFrame:
    """(doc_id, fp, cells, size, key) of the set of distinct shingles: fingerprint as numbers
    of 64 bits, the cells its votes choose, size and a 128-bit hash; with counts of buckets also
    the `prefix` for the similarity."""
    given = None if counts is None else docs.sparkSession.sparkContext.broadcast(counts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cast = np.zeros((b.num_rows, max(bits, VOTES)), np.int64)
            sizes, keys, heads = np.zeros(b.num_rows, np.int32), [], []
            for r, x in enumerate(b.column(1)):
                every = _shingles(x.as_py(), words)
                cast[r], sizes[r] = wide_votes(every, cast.shape[1]), len(every)
                keys.append(xxhash.xxh3_128_digest(every.tobytes()))
                if given is not None:
                    heads.append(prefix(every, given.value, least).view(np.int64))
            fps, cells = wide_fingerprints(cast[:, :bits]).view(np.int64), strongest(cast[:, :VOTES])
            lists = [pa.array(list(fps), pa.list_(pa.int64())), pa.array(list(cells), pa.list_(pa.int16()))]
            more = [] if given is None else [pa.array(heads, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([b.column(0), *lists, pa.array(sizes), pa.array(keys, pa.binary()), *more], names=["doc_id", "fp", "cells", "size", "key", *["prefix"] * len(more)])

    schema = "doc_id long, fp array<long>, cells array<short>, size int, key binary" + ", prefix array<long>" * (given is not None)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("t")).mapInArrow(run, schema)


def shingle_sets(texts: DataFrame, words: int) -> DataFrame:
    """texts(node, text, and columns to carry) with `key` and `hashes`, the distinct shingle
    hashes of each text and their 128-bit hash, in place of the text. Where texts have a
    column `wanted`, only rows with that key are kept."""
    carried = [c for c in texts.columns if c != "text"]
    wanted = "wanted" in carried

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for s in range(0, whole.num_rows, 256):
                b = whole.slice(s, 256)
                sets = [_shingles(x.as_py(), words) for x in b.column(len(carried))]
                keys = [xxhash.xxh3_128_digest(x.tobytes()) for x in sets]
                made = pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(keys, pa.binary()), pa.array([x.view(np.int64) for x in sets], pa.list_(pa.int64()))], names=[*carried, "key", "hashes"])
                yield made.filter(pa.array([k == w.as_py() for k, w in zip(keys, b.column(carried.index("wanted")), strict=True)])) if wanted else made

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in texts.schema.fields if f.name != "text")
    return texts.select(*carried, F.col("text").cast("binary").alias("text")).mapInArrow(run, f"{schema}, key binary, hashes array<long>")


# --- tiles ----------------------------------------------------------------------------------


def near_rows(fp: np.ndarray, size: np.ndarray, i: np.ndarray, j: np.ndarray, radius: int, least: float) -> np.ndarray:
    """Which of the row pairs are within the radius and of sizes that allow the similarity."""
    a, b = size[i], size[j]
    return (np.bitwise_count(fp[i] ^ fp[j]).sum(axis=1, dtype=np.uint16) <= radius) & (np.minimum(a, b) >= least * np.maximum(a, b))


def near_blocks(fx: np.ndarray, sx: np.ndarray, fy: np.ndarray, sy: np.ndarray, radius: int, least: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, distance) of such pairs between two tiles, some rows of the first at a time."""
    for s in range(0, len(fx), ROWS):
        apart = np.zeros((len(fx[s : s + ROWS]), len(fy)), np.uint16)
        for k in range(fx.shape[1]):
            apart += np.bitwise_count(fx[s : s + ROWS, None, k] ^ fy[None, :, k])
        i, j = np.nonzero(apart <= radius)
        a, b = sx[i + s], sy[j]
        fine = np.minimum(a, b) >= least * np.maximum(a, b)
        i, j = i[fine], j[fine]
        if len(i):
            yield i + s, j, apart[i, j]


def _groups(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[pa.Table]:
    """Tables of whole groups from batches in which equal values of the column are neighbours."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        key = b.column(column).to_numpy()
        if held and held[-1].column(column)[held[-1].num_rows - 1].as_py() != key[0]:
            yield pa.Table.from_batches(held)
            held = []
        others = np.nonzero(key != key[-1])[0]
        cut = int(others[-1]) + 1 if len(others) else 0
        if cut:
            yield pa.Table.from_batches([*held, b.slice(0, cut)])
            held = []
        held.append(b.slice(cut))
    if held:
        yield pa.Table.from_batches(held)


def _column(t: pa.Table | pa.RecordBatch, name: str) -> np.ndarray:
    c = t[name].combine_chunks() if isinstance(t, pa.Table) else t.column(name)
    return c.to_numpy(zero_copy_only=False)


def _fingerprints(t: pa.Table) -> np.ndarray:
    c = t["fp"].combine_chunks()
    return c.flatten().to_numpy().view(np.uint64).reshape(t.num_rows, -1)


def _starts(key: np.ndarray) -> np.ndarray:
    """Places where a group begins, and the end."""
    return np.concatenate([[0], np.nonzero(key[1:] != key[:-1])[0] + 1, [len(key)]])


def _links(x: np.ndarray, y: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x), pa.array(y)], names=["x", "y"])


def _forest(node: np.ndarray, label: np.ndarray) -> pa.RecordBatch:
    far = np.nonzero(node != node[label])[0]
    return _links(node[far], node[label[far]])


def cell_links(nodes: DataFrame, radius: int, least: float) -> DataFrame:
    """(x, y): a spanning forest, cell by cell, of the candidate links between nodes (node,
    fp, size, cells)."""
    cell = F.posexplode("cells").alias("kind", "at")
    placed = nodes.select(cell, "node", "fp", "size").select((F.col("kind") * (2 * STRONGEST) ** 2 + F.col("at")).alias("cell"), "node", "size", "fp")
    large = stored(placed.groupBy("cell").agg(F.count("*").alias("n")).where(F.col("n") > TILE))
    n_large = large.count()
    small, met = placed, None
    if n_large:
        few = F.broadcast(large) if n_large < LISTED else large
        small, met = placed.join(few, "cell", "left_anti"), placed.join(few, "cell")
    out = stored(swept(small, met, radius, least).distinct())
    discard(large)
    return out


def prefix_links(nodes: DataFrame, radius: int, least: float) -> DataFrame:
    """The same by the shingles of nodes' prefixes (node, fp, size, prefix): every similar pair
    within the radius shares one. Shingles of one node only go before fingerprints come."""
    index = stored(nodes.select(F.explode("prefix").alias("cell"), "node"))
    shared = stored(index.groupBy("cell").agg(F.count("*").alias("n")).where("n > 1"))
    n_large = shared.where(F.col("n") > TILE).limit(1).count()
    placed = index.join(shared, "cell").join(nodes.select("node", "size", "fp"), "node").select("cell", "node", "size", "fp", "n")
    met = placed.where(F.col("n") > TILE) if n_large else None
    out = stored(swept(placed.where(F.col("n") <= TILE).drop("n"), met, radius, least).distinct())
    discard(index, shared)
    return out


def swept(small: DataFrame, met: DataFrame | None, radius: int, least: float) -> DataFrame:
    """(x, y) of cells (cell, node, size, fp) up to a tile, and of larger ones (with n)."""
    spark = small.sparkSession

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _groups(batches, 0):
            key, node, size, fp = _column(t, "cell"), _column(t, "node"), _column(t, "size"), _fingerprints(t)
            starts = _starts(key)
            length = np.diff(starts)
            label = np.arange(len(node))
            end = np.repeat(starts[1:], length)
            few = np.nonzero(np.repeat(length <= SMALL, length))[0]
            for step in range(1, SMALL):
                few = few[few + step < end[few]]
                if not len(few):
                    break
                near = few[near_rows(fp, size, few, few + step, radius, least)]
                spread_labels(label, near, near + step)
            for g in np.nonzero(length > SMALL)[0]:
                a, b = starts[g], starts[g + 1]
                own = np.arange(b - a)
                for i, j, _ in near_blocks(fp[a:b], size[a:b], fp[a:b], size[a:b], radius, least):
                    spread_labels(own, i, j)
                    if not own.any():  # all are linked, and more pairs add nothing
                        break
                label[a:b] = own + a
            yield _forest(node, label)

    links = small.repartition(partitions(spark), "cell").sortWithinPartitions("cell").mapInArrow(sweep, "x long, y long")
    return links if met is None else links.unionByName(tile_links(met, radius, least))


def tile_links(met: DataFrame, radius: int, least: float) -> DataFrame:
    """The same for cells of more nodes (cell, node, size, fp, n) than a tile may have."""
    # A ratio of sizes that allows the similarity is less than one step (the margin is for rounding).
    step = F.floor(F.log(F.col("size").cast("double")) / -math.log(0.999 * least)).cast("int")
    tiles = stored(
        met.select("cell", step.alias("step"), F.pmod(F.xxhash64("node"), F.ceil(F.col("n") / TILE)).cast("int").alias("chunk"), "node", "size", "fp")
        .groupBy("cell", "step", "chunk").agg(F.collect_list(F.struct("node", "size", "fp")).alias("held"))
    )
    names = tiles.select("cell", "step", "chunk")
    other = names.select("cell", F.col("step").alias("step2"), F.col("chunk").alias("chunk2"))
    left = tiles.select("cell", "step", "chunk", F.col("held").alias("left"), F.explode(F.array(F.col("step"), F.col("step") + 1)).alias("step2"))
    pairs = left.join(other, ["cell", "step2"]).where("step2 != step or chunk2 >= chunk")
    pairs = pairs.join(tiles.select("cell", F.col("step").alias("step2"), F.col("chunk").alias("chunk2"), F.col("held").alias("right")), ["cell", "step2", "chunk2"])

    def side(column: pa.Array, r: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rows = column[r].values
        return rows.field("node").to_numpy(), rows.field("size").to_numpy(), rows.field("fp").flatten().to_numpy().view(np.uint64).reshape(len(rows), -1)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                (nx, sx, fx), (ny, sy, fy) = side(b.column(0), r), side(b.column(1), r)
                label = np.arange(len(nx) + len(ny))
                for i, j, _ in near_blocks(fx, sx, fy, sy, radius, least):
                    spread_labels(label, i, j + len(nx))
                yield _forest(np.concatenate([nx, ny]), label)

    return pairs.select("left", "right").mapInArrow(compare, "x long, y long")


# --- verification ---------------------------------------------------------------------------


class Overlaps:
    """Numbers of shingles that rows share. Shingles of one row only are left out; the others
    are bit sets where these fit, else lists of numbers."""

    def __init__(self, flat: np.ndarray, starts: np.ndarray) -> None:
        _, number, often = np.unique(flat, return_inverse=True, return_counts=True)
        common = often > 1
        new = np.cumsum(common) - 1
        keep = common[number]
        row = np.repeat(np.arange(len(starts) - 1), np.diff(starts))[keep]
        self.ids = new[number[keep]]
        self.starts = np.searchsorted(row, np.arange(len(starts)))
        n, words = len(starts) - 1, -(-int(common.sum()) // 64)
        self.bits = None
        if n * words * 8 <= BITSET:
            self.bits = np.zeros((n, words), np.uint64)
            for s in range(0, n, step := max(1, BITSET // (words * 64 + 1))):
                a, b = np.searchsorted(row, (s, s + step))
                octets = np.zeros((min(step, n - s), words * 64), np.uint8)
                octets[row[a:b] - s, self.ids[a:b]] = 1
                self.bits[s : s + step] = np.packbits(octets, axis=1, bitorder="little").view(np.uint64)

    def shared(self, i: int, js: np.ndarray) -> np.ndarray:
        if self.bits is not None:
            return np.bitwise_count(self.bits[js] & self.bits[i]).sum(axis=1, dtype=np.int64)
        own = self.ids[self.starts[i] : self.starts[i + 1]]
        return np.array([len(np.intersect1d(own, self.ids[self.starts[j] : self.starts[j + 1]], assume_unique=True)) for j in js], np.int64)


def verified_labels(label: np.ndarray, fp: np.ndarray, flat: np.ndarray, starts: np.ndarray, open_: np.ndarray, radius: int, least: float) -> np.ndarray:
    """Row labels after linking all rows of one group that have the similarity, are within
    the radius, and of which at least one is open. Equal labels are linked already. First each
    row's nearest candidates are verified, then all that still lie in other classes."""
    size, n = np.diff(starts), len(label)
    _, first, inverse = np.unique(label, return_index=True, return_inverse=True)
    at = first[inverse].astype(np.int64)  # a row number for each class
    overlaps = Overlaps(flat, starts)
    for nearest in (True, False):
        for s in range(0, n, ROWS):
            rows = np.arange(s, min(s + ROWS, n))
            for i0, j, apart in near_blocks(fp[rows], size[rows], fp, size, radius, least):
                i = rows[i0]
                fine = (i != j if nearest else i < j) & (open_[i] | open_[j]) & (at[i] != at[j])
                i, j, apart = i[fine], j[fine], apart[fine]
                if nearest:
                    order = np.lexsort((apart, i))
                    i, j = i[order], j[order]
                    top = np.arange(len(i)) - np.searchsorted(i, i) < NEAREST
                    i, j = i[top], j[top]
                ends = _starts(i) if len(i) else [0]
                for a, b in zip(ends[:-1], ends[1:], strict=True):
                    x, js = i[a], j[a:b]
                    js = js[at[js] != at[x]]
                    if len(js):
                        both = overlaps.shared(x, js)
                        js = js[both >= least * (size[x] + size[js] - both)]
                        spread_labels(at, np.full(len(js), x), js)
    return at


def _verify(groups: DataFrame, radius: int, least: float) -> DataFrame:
    """(x, y): forests of verified links within groups (grp, node, label, open, fp, hashes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _groups(batches, 0):
            key, node, label, open_ = (_column(t, c) for c in ("grp", "node", "label", "open"))
            fp, sets = _fingerprints(t), t["hashes"].combine_chunks()
            starts, flat = sets.offsets.to_numpy(), sets.values.to_numpy()
            ends = _starts(key)
            xs, ys = [], []
            for a, b in zip(ends[:-1], ends[1:], strict=True):
                own = starts[a : b + 1]
                at = verified_labels(label[a:b], fp[a:b], flat[own[0] : own[-1]], own - own[0], open_[a:b], radius, least)
                far = np.nonzero(at != np.arange(b - a))[0]
                xs.append(node[a + far])
                ys.append(node[a + at[far]])
            x, y = np.concatenate(xs), np.concatenate(ys)
            yield _links(x[x != y], y[x != y])

    spark = groups.sparkSession
    dealt = groups.select("grp", "node", "label", "open", "fp", "hashes").repartition(partitions(spark), "grp").sortWithinPartitions("grp")
    return dealt.mapInArrow(run, "x long, y long")


def verified_links(asked: DataFrame, rows: DataFrame, radius: int, least: float) -> DataFrame:
    """(x, y): a spanning forest of the verified links of candidates asked (node, component,
    size); rows are the same with their shingles (node, component, fp, hashes)."""
    whole = asked.groupBy("component").agg(F.sum("size").alias("shingles"))
    pieces = stored(whole.select("component", F.ceil(F.col("shingles") / PIECE).cast("int").alias("pieces")).where("pieces > 1"))
    cut = pieces.count()
    piece = F.lit(0)
    if cut:
        rows = rows.join(F.broadcast(pieces) if cut < LISTED else pieces, "component", "left")
        piece = F.pmod(F.xxhash64("node"), F.coalesce("pieces", F.lit(1)))
    rows = rows.withColumn("piece", piece.cast("int"))
    if cut:
        rows = stored(rows)  # used in all three rounds
    group = F.xxhash64("component", "piece").alias("grp")
    links = stored(_verify(rows.select(group, "node", F.col("node").alias("label"), F.lit(True).alias("open"), "fp", "hashes"), radius, least))
    made = [pieces]
    if cut:
        large = rows.where("pieces is not null")

        def classed(links: DataFrame) -> DataFrame:
            """The large components' nodes with their class, and how many nodes that has."""
            return large.select("node", "component", "piece").join(connected_components(links, "x", "y").withColumnRenamed("component", "label"), "node", "left").withColumn("label", F.coalesce("label", "node"))

        def largest(of: DataFrame, *keys: str) -> DataFrame:
            n = of.groupBy(*keys, "label").agg(F.count("*").alias("n"))
            return n.groupBy(*keys).agg(F.max_by("label", F.struct("n", "label")).alias("label"))

        # the largest classes of the pieces, by a few nodes each
        now = stored(classed(links))
        made += [rows, links, now]
        rank = F.row_number().over(Window.partitionBy("component", "piece").orderBy(F.xxhash64("node", F.lit(1)), "node"))
        sent = now.join(largest(now, "component", "piece"), ["component", "piece", "label"], "left_semi").withColumn("rank", rank).where(F.col("rank") <= ENVOYS).select("node", "label")
        envoys = large.join(sent, "node").select(F.xxhash64("component").alias("grp"), "node", "label", F.lit(True).alias("open"), "fp", "hashes")
        links = stored(links.unionByName(_verify(envoys, radius, least)))
        # what is outside the component's largest class, against everything
        now = stored(classed(links))
        minor = stored(
            now.join(largest(now, "component").withColumnRenamed("label", "major"), "component").where("label != major").select("node", "label", "component")
        )
        load = large.select("node", F.size("hashes").alias("size")).join(minor.select("node", "component"), "node")
        slices = stored(load.groupBy("component").agg(F.ceil(F.sum("size") / PIECE).cast("int").alias("slices")))
        made += [links, now, minor, slices]
        everyone = large.join(now.select("node", "label"), "node").join(minor.select("node", F.lit(True).alias("minor")), "node", "left").withColumn("open", F.coalesce("minor", F.lit(False)))
        every = everyone.join(slices, "component").select("component", "piece", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"), "node", "label", "open", "fp", "hashes")
        few = (
            everyone.where("open").join(slices, "component").withColumn("home", F.col("piece"))
            .withColumn("slice", F.pmod(F.xxhash64("node", F.lit(2)), F.col("slices")).cast("int"))
            .withColumn("piece", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1))).where("piece != home")
            .select("component", "piece", "slice", "node", "label", "open", "fp", "hashes")
        )
        met = every.unionByName(few).withColumn("grp", F.xxhash64("component", "piece", "slice"))
        links = stored(links.unionByName(_verify(met, radius, least)))
    discard(*made)
    return links


def near_duplicates(docs: DataFrame, least: float = 0.8, words: int = 5, radius: int = 12, id_col: str = "doc_id", text_col: str = "text", bits: int = 64) -> DataFrame:
    """(doc_id, component_id), one row per distinct id: the smallest id reachable over links.

    Texts link where their sets of `words`-word shingles (a shorter text is one shingle) have
    a Jaccard similarity of at least `least`, their fingerprints differ in at most
    `radius` of `bits` bits, and candidates lead from one to the other. 72 of 256 bits leave
    out next to no similar pair, and cells and prefixes none. Null and empty texts have no shingles and link
    with each other only; rows that repeat an id are linked; null ids are left out; an empty
    table gives an empty result. Other columns are ignored, whatever their names.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("node"), F.col(text_col).alias("text")).where("node is not null")
    rows = stored(profiles(texts, words, "node", "text", bits, bucket_counts(texts, words), least))
    # the set alone determines fp, size and key, so equal sets are one node
    held = stored(rows.groupBy("size", "key").agg(F.min("doc_id").alias("node"), F.first("fp").alias("fp"), F.first("cells").alias("cells"), F.first("prefix").alias("prefix")))
    ids = stored(rows.select("doc_id", "size", "key"))
    discard(rows)
    several = stored(ids.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"))
    nodes = held.where("size > 0")
    found = cell_links(nodes.select("node", "fp", "size", "cells"), radius, least)
    release_shuffles(docs.sparkSession)
    rest = prefix_links(nodes.select("node", "fp", "size", "prefix"), radius, least)
    release_shuffles(docs.sparkSession)
    asked = stored(connected_components(found.unionByName(rest), "x", "y").join(nodes.select("node", "key", "fp", "size"), "node"))
    again = several.limit(1).count() > 0
    if again:  # one row a node and set, however often it stands there
        own = shingle_sets(texts.join(asked.select("node").distinct(), "node", "left_semi"), words)
        sets = own.groupBy("node", "key").agg(F.first("hashes").alias("hashes")).join(asked, ["node", "key"])
    else:
        sets = shingle_sets(texts.join(asked.select("node", F.col("key").alias("wanted"), "component", "fp"), "node").select("node", "wanted", "component", "fp", "text"), words)
    links = verified_links(asked, sets, radius, least)
    every = links
    if again:
        every = links.unionByName(ids.join(several, "doc_id").join(held, ["size", "key"]).select(F.col("doc_id").alias("x"), F.col("node").alias("y")))
    # a copy meets its node only here, so that no node becomes the centre of all its copies
    classes = stored(connected_components(every, "x", "y"))
    of = held.select("size", "key", "node").join(classes, "node", "left").select("size", "key", F.coalesce("component", "node").alias("component"))
    out = stored(ids.join(of, ["size", "key"]).groupBy("doc_id").agg(F.min("component").alias("component_id")))
    discard(ids, held, several, found, rest, asked, links, classes)
    release_shuffles(docs.sparkSession)
    return out
