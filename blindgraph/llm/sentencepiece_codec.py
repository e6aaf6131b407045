"""SentencePiece encoding and decoding: unigram Viterbi over a double-array trie of pieces."""

from __future__ import annotations

import itertools
from array import array
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import pieces as P


class DoubleArray:
    """A trie over bytes in two arrays: the child of state s by code c is base[s] + c if
    check there says s. Code 0 ends a key, and its base holds the key's value, negated."""

    def __init__(self, keys: Sequence[tuple[bytes, int]]) -> None:
        root: dict = {}
        for key, value in keys:
            node = root
            for c in key:
                node = node.setdefault(c + 1, {})
            node[0] = value
        self.base, self.check = array("i", [0] * 1024), array("i", [-1] * 1024)
        self.check[0] = 0
        free, todo = 1, [(root, 0)]
        while todo:
            node, state = todo.pop()
            codes = sorted(node)
            while free < len(self.check) and self.check[free] >= 0:
                free += 1
            b = max(1, free - codes[0])
            while True:
                self._grow(b + codes[-1] + 1)
                if all(self.check[b + c] < 0 for c in codes):
                    break
                b += 1
            self.base[state] = b
            for c in codes:
                self.check[b + c] = state
            for c in codes:
                if c:
                    todo.append((node[c], b + c))
                else:
                    self.base[b] = -node[0] - 1

    def _grow(self, n: int) -> None:
        if n > len(self.base):
            more = max(n, 2 * len(self.base)) - len(self.base)
            self.base.extend([0] * more)
            self.check.extend([-1] * more)

    def prefixes(self, text: bytes, at: int) -> Iterator[tuple[int, int]]:
        """(end, value) of the keys that start at a place of text, shortest first."""
        base, check, state = self.base, self.check, 0
        for end in range(at, len(text)):
            to = base[state] + text[end] + 1
            if to >= len(check) or check[to] != state:
                return
            state = to
            leaf = base[state]
            if check[leaf] == state and base[leaf] < 0:
                yield end + 1, -base[leaf] - 1


class Codec:
    """Encode and decode under a vocabulary; `trie` may be handed over ready-made."""

    def __init__(self, vocabulary: P.Vocabulary, trie: DoubleArray | None = None) -> None:
        self.vocabulary = v = vocabulary
        self.trie = trie or DoubleArray([(v.pieces[i].encode(), i) for i in v.matchable])
        self.find = v.splitter().findall
        self.bytes_of = v.byte_ids
        self.unk, self.unk_id = v.unk_score, v.unk_id
        self.raw = [bytes([int(p[3:5], 16)]) if k == P.BYTE else b"" if k == P.CONTROL else " ⁇ ".encode() if k == P.UNKNOWN else p.replace(P.SPACE, " ").encode() for p, k in zip(v.pieces, v.kinds, strict=True)]
        self.raw_array = pa.array(self.raw, pa.large_binary())
        self.byte_ids = np.array(v.byte_ids, np.int64)
        self.known: dict[str, tuple[int, ...]] = {}
        self.base, self.check = (np.array(x, np.int32) for x in (self.trie.base, self.trie.check))
        self.scores = np.array(v.scores, np.float64)

    def words(self, ws: Sequence[str]) -> list[tuple[int, ...]]:
        """Ids of the best paths of many stretches: all walk the trie at once, and the path
        search advances in all of them from start to start."""
        texts = [w.encode() for w in ws]
        size = np.fromiter(map(len, texts), np.int64, len(texts))
        # every stretch has a place for its end, so that places are path nodes
        first = np.concatenate([[0], np.cumsum(size + 1)])
        octet = np.zeros(first[-1], np.int64)
        inside = np.ones(first[-1], bool)
        inside[first[1:] - 1] = False
        octet[inside] = np.frombuffer(b"".join(texts), np.uint8)
        octet[~inside] = -1
        node = np.nonzero(inside & ((octet & 0xC0) != 0x80))[0]
        width = 1 + (octet[node] >= 0xC0) + (octet[node] >= 0xE0) + (octet[node] >= 0xF0)
        at, state, depth = node, np.zeros(len(node), np.int64), 0
        found = []
        while len(at):
            c = octet[at + depth]
            to = self.base[state] + c + 1
            to[(c < 0) | (to >= len(self.check))] = 0
            go = (to > 0) & (self.check[to] == state)
            at, state = at[go], to[go]
            depth += 1
            leaf = self.base[state]
            hit = (self.check[leaf] == state) & (self.base[leaf] < 0)
            found.append((at[hit], at[hit] + depth, -self.base[leaf[hit]].astype(np.int64) - 1))
        begin, end, value = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3
        known_single = np.zeros(first[-1] + 1, bool)
        step = np.zeros(first[-1] + 1, np.int64)
        step[node] = width
        known_single[begin[end == begin + step[begin]]] = True
        lone = node[~known_single[node]]
        begin, end = np.concatenate([begin, lone]), np.concatenate([end, lone + step[lone]])
        value = np.concatenate([value, np.full(len(lone), -1)])
        gain = np.where(value < 0, self.unk, self.scores[value])
        owner = np.repeat(np.arange(len(ws)), size + 1)
        offset = begin - first[owner[begin]]
        order = np.argsort(offset, kind="stable")
        begin, end, value, gain, offset = begin[order], end[order], value[order], gain[order], offset[order]
        best = np.full(first[-1], -np.inf)
        best[first[:-1]] = 0.0
        back, piece = np.zeros(first[-1], np.int64), np.full(first[-1], -2)
        cuts = np.searchsorted(offset, np.arange(offset[-1] + 2)) if len(offset) else [0]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            if lo < hi:
                s = best[begin[lo:hi]] + gain[lo:hi]
                up = np.nonzero(s > best[end[lo:hi]])[0] + lo
                best[end[up]], back[end[up]], piece[end[up]] = s[up - lo], begin[up], value[up]
        here = first[1:] - 1
        which, taken = np.nonzero(here > first[:-1])[0], []
        here = here[which]
        while len(here):
            taken.append((which, piece[here], back[here], here))
            here = back[here]
            more = here > first[which]
            which, here = which[more], here[more]
        if not taken:
            return [()] * len(ws)
        # steps were taken from the ends: turned round and sorted by stretch they run forwards
        owner, p, lo, hi = (np.concatenate(x[::-1]) for x in zip(*taken, strict=True))
        order = np.argsort(owner, kind="stable")
        owner, p, lo, hi = owner[order], p[order], lo[order], hi[order]
        if (p < 0).any():
            if self.bytes_of:  # a place for each byte
                width = np.where(p < 0, hi - lo, 1)
                within = np.arange(width.sum()) - np.repeat(np.cumsum(width) - width, width)
                owner, p, lo = np.repeat(owner, width), np.repeat(p, width), np.repeat(lo, width)
                p = np.where(p < 0, self.byte_ids[octet[lo + within]], p)
            else:
                p = np.where(p < 0, self.unk_id, p)
        ids, ends = p.tolist(), np.searchsorted(owner, np.arange(len(ws) + 1)).tolist()
        return [tuple(ids[a:b]) for a, b in itertools.pairwise(ends)]

    def learn(self, texts: Sequence[str | None]) -> list[list[str]]:
        """The stretches of each text; the short new ones are solved together."""
        split = [self.find(self.vocabulary.normalized(t or "")) for t in texts]
        every = set().union(*split)
        new = every.difference(self.known)
        if len(self.known) + len(new) > P.CACHE:
            self.known.clear()
            new = every
        todo = [w for w in new if len(w) <= P.CACHED_LENGTH]
        for s in range(0, len(todo), 20_000):
            part = todo[s : s + 20_000]
            self.known.update(zip(part, self.words(part), strict=True))
        return split

    def word(self, w: str) -> tuple[int, ...]:
        """Ids of the best path over one stretch."""
        text, scores, n = w.encode(), self.vocabulary.scores, len(w.encode())
        best: list[float | None] = [None] * (n + 1)
        back, piece = [0] * (n + 1), [-1] * (n + 1)
        best[0], at = 0.0, 0
        while at < n:
            lead = text[at]
            width = 1 if lead < 0x80 else 2 if lead < 0xE0 else 3 if lead < 0xF0 else 4
            here, single = best[at], False
            for end, value in self.trie.prefixes(text, at):
                s = here + scores[value]
                if best[end] is None or s > best[end]:
                    best[end], back[end], piece[end] = s, at, value
                single |= end == at + width
            if not single:
                end, s = at + width, here + self.unk
                if best[end] is None or s > best[end]:
                    best[end], back[end], piece[end] = s, at, -1
            at += width
        out: list[int] = []
        while n:
            if piece[n] >= 0:
                out.append(piece[n])
            elif self.bytes_of:
                out.extend(self.bytes_of[c] for c in reversed(text[back[n] : n]))
            else:
                out.append(self.unk_id)
            n = back[n]
        return tuple(reversed(out))

    def encode_batch(self, texts: Sequence[str | None]) -> list[list[int] | None]:
        out: list[list[int] | None] = []
        for text, ws in zip(texts, self.learn(texts), strict=True):
            try:
                ids = list(itertools.chain.from_iterable(map(self.known.__getitem__, ws)))
            except KeyError:  # a long stretch, which is not remembered
                ids = list(itertools.chain.from_iterable(self.known[w] if len(w) <= P.CACHED_LENGTH else self.word(w) for w in ws))
            out.append(None if text is None else ids)
        return out

    def encode(self, text: str) -> list[int]:
        return self.encode_batch([text])[0] or []

    def decode_batch(self, flat: pa.Array, ends: Sequence[int]) -> Iterator[bytes]:
        """The bytes that `decode` reads as a text, of many sequences laid end to end: all pieces
        are taken at once. `ends` begins with 0."""
        taken = self.raw_array.take(flat)
        octets = taken.buffers()[2].to_pybytes() if taken.buffers()[2] else b""
        at = np.frombuffer(taken.buffers()[1], np.int64)[list(ends)].tolist() if len(flat) else [0] * len(ends)
        for a, b in itertools.pairwise(at):
            yield octets[a + 1 if self.vocabulary.dummy_prefix and octets[a : a + 1] == b" " and a < b else a : b]

    def decode(self, ids: Sequence[int]) -> str:
        """Markers become spaces, byte pieces their bytes, and the first space goes."""
        text = b"".join(map(self.raw.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if self.vocabulary.dummy_prefix and text[:1] == " " else text


def encode_documents(docs: DataFrame, vocabulary: P.Vocabulary, id_col: str = "doc_id", text_col: str = "text", keep: Sequence[str] = ()) -> DataFrame:
    """(doc_id, *keep, ids, n_tokens, round_trip), one row per row of docs.

    ids are the piece ids; round_trip says that they decode to the text again (a text that
    holds the space marker itself does not). A null text has null ids, no tokens and a true
    round_trip; an empty text no ids; null doc_ids and repeated rows are kept; an empty
    table gives an empty result. Columns other than `keep` are ignored.
    """
    trie = Codec(vocabulary).trie
    given = docs.sparkSession.sparkContext.broadcast((vocabulary, trie))
    taken = docs.select(F.col(id_col).cast("long").alias("doc_id"), *keep, F.col(text_col).cast("string").alias("_text"))

    names = [*taken.columns[:-1], "ids", "n_tokens", "round_trip"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(*given.value)
        for b in batches:
            for s in range(0, b.num_rows, 256):
                part = b.slice(s, 256)
                texts = [x.as_py() for x in part.column(part.num_columns - 1)]
                ids = codec.encode_batch(texts)
                flat = array("i")
                ends = [0]
                for x in ids:
                    flat.extend(x or ())
                    ends.append(len(flat))
                values = pa.array(memoryview(flat), pa.int32()) if flat else pa.array([], pa.int32())
                # bytes that differ may still read as the same text
                same = [t is None or got == t.encode() or codec.decode(x) == t for t, x, got in zip(texts, ids, codec.decode_batch(values, ends), strict=True)]
                made = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), values, mask=pa.array([x is None for x in ids]))
                yield pa.RecordBatch.from_arrays(
                    [*part.columns[:-1], made, pa.array([len(x or ()) for x in ids], pa.int64()), pa.array(same)],
                    names=names,
                )

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in taken.schema.fields[:-1])
    return taken.mapInArrow(run, f"{fields}, ids array<int>, n_tokens long, round_trip boolean")
