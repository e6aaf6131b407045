"""Language identification by prediction by partial matching.

Each language has a variable-order context tree over bytes of its training texts. A byte
costs -log2 of its probability in the longest context known; a byte that this context has
not seen costs the escape probability (distinct / (total + distinct)) and goes on to the
next shorter context, where bytes already excluded do not count; at the end stands the
uniform distribution over the bytes left. Statistics are frozen, so a context's costs form a
table, and a text's exact code length is the sum of one table cell a byte.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ORDER = 3
CELLS = 64_000_000  # of the cost table, four bytes each: what is broadcast at most
PAD = b" " * ORDER
PIECE = 1 << 20
_LETTER = re.compile(r"[^\W\d_]")


def grams_of(text: str) -> Iterator[np.ndarray]:
    """Codes of every byte with the three before it, a bounded piece at a time."""
    data = PAD + text.lower().encode("utf-8", "replace")
    for at in range(ORDER, len(data), PIECE):
        x = np.frombuffer(data[at - ORDER : at + PIECE], np.uint8).astype(np.int64)
        yield x[:-3] << 24 | x[1:-2] << 16 | x[2:-1] << 8 | x[3:]


def gram_counts(docs: DataFrame) -> DataFrame:
    """(lang, gram, n) of rows (lang, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lang, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                for codes in grams_of(text.as_py()):
                    gram, n = np.unique(codes, return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(gram), pa.string()), pa.array(gram), pa.array(n)], names=["lang", "gram", "n"])

    return docs.select("lang", "text").mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


@dataclass
class Model:
    """langs; symbol: byte to alphabet number; state: last three symbols to context number;
    cost: bits of context and next symbol, one column a language; sizes: bytes a symbol
    stands for (the last symbol stands for all bytes never seen)."""

    langs: list[str]
    symbol: np.ndarray
    state: np.ndarray
    cost: np.ndarray
    sizes: np.ndarray


def _merge(code: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    to, inverse = np.unique(code, return_inverse=True)
    return to, np.bincount(inverse, weights=n, minlength=len(to))


def train(counts: dict[str, tuple[np.ndarray, np.ndarray]], rare: int = 2, cells: int = CELLS) -> Model:
    """Build from each language's (gram, n). Contexts of the longest order that all
    languages together saw fewer than `rare` times are left to shorter ones. With so many
    languages or bytes that contexts times bytes times languages exceed `cells`, more is asked
    of contexts of every order until the table fits: the broadcast has a bound, whatever the
    number of languages."""
    langs = sorted(counts)
    every = np.unique(np.concatenate([g for g, _ in counts.values()]))
    seen = np.unique(np.concatenate([(every >> s) & 255 for s in (0, 8, 16, 24)]))
    a = len(seen) + 1
    symbol = np.full(256, a - 1, np.int64)
    symbol[seen] = np.arange(len(seen))
    sizes = np.ones(a)
    sizes[-1] = 256 - len(seen)

    def code(gram: np.ndarray) -> np.ndarray:
        out = np.zeros(len(gram), np.int64)
        for s in (24, 16, 8, 0):
            out = out * a + symbol[(gram >> s) & 255]
        return out

    own = {k: (code(g), n.astype(float)) for k, (g, n) in counts.items()}
    seen_by = [_merge(np.concatenate([c % a ** (d + 1) // a for c, _ in own.values()]), np.concatenate([n for _, n in own.values()])) for d in range(ORDER + 1)]
    least = [1] * ORDER + [rare]
    while sum(int((n >= k).sum()) for (_, n), k in zip(seen_by[1:], least[1:], strict=True)) * a * len(langs) > cells:
        least = [1] + [2 * max(least)] * ORDER
    # by order, the codes of the contexts that are kept; a context of more bytes is seen no more
    # often than its own end, so that no context loses its shorter one
    contexts = [ctx[n >= k] for (ctx, n), k in zip(seen_by, least, strict=True)]
    parents = [None] + [np.searchsorted(contexts[d - 1], contexts[d] % a ** (d - 1)) for d in range(1, ORDER + 1)]
    starts = np.concatenate([[0], np.cumsum([len(c) for c in contexts])])
    cost = np.empty((starts[-1], a, len(langs)), np.float32)
    for col, lang in enumerate(langs):
        c4, n4 = own[lang]
        table = []
        for d in range(ORDER + 1):
            key, n = _merge(c4 % a ** (d + 1), n4)
            at = np.searchsorted(contexts[d], key // a)
            ok = at < len(contexts[d])
            ok[ok] = contexts[d][at[ok]] == (key // a)[ok]
            one = np.zeros((len(contexts[d]), a))
            one[at[ok], (key % a)[ok]] = n[ok]
            table.append(one)
        escaped = None  # costs after an escape from the context one shorter
        costs = None
        with np.errstate(divide="ignore", invalid="ignore"):
            for d, n in enumerate(table):
                total, kinds = n.sum(axis=1, keepdims=True), (n > 0).sum(axis=1, keepdims=True)
                if d == 0:
                    after = np.full(n.shape, math.log2(max(1, 256 - int(kinds[0, 0]))))
                    before = np.full(n.shape, 8.0)
                else:
                    up = parents[d]
                    m = np.where(n > 0, 0, table[d - 1][up])  # what the shorter one has beside
                    t, k = m.sum(axis=1, keepdims=True), (m > 0).sum(axis=1, keepdims=True)
                    after = np.where(m > 0, -np.log2(m / (t + k)), np.where(k > 0, -np.log2(k / (t + k)), 0) + escaped[up])
                    before = costs[up]
                costs = np.where(total > 0, np.where(n > 0, -np.log2(n / (total + kinds)), -np.log2(kinds / (total + kinds)) + after), before)
                # an unseen context escapes for free: what holds for the shorter one goes on
                escaped = after if d == 0 else np.where(total > 0, after, escaped[up])
                cost[starts[d] : starts[d + 1], :, col] = costs
    short = np.arange(a)
    s1 = np.full(a, 0, np.int64)
    at = np.searchsorted(contexts[1], short)
    ok = (at < len(contexts[1])) & (contexts[1][np.minimum(at, len(contexts[1]) - 1)] == short)
    s1[ok] = starts[1] + at[ok]
    s2 = np.tile(s1, a)
    s2[contexts[2]] = starts[2] + np.arange(len(contexts[2]))
    s3 = np.tile(s2, a)
    s3[contexts[3]] = starts[3] + np.arange(len(contexts[3]))
    return Model(langs, symbol, s3.astype(np.int32), cost.reshape(-1, len(langs)), sizes)


def code_lengths(model: Model, texts: list[str | None]) -> np.ndarray:
    """Bits of each text in each language."""
    a, out = len(model.sizes), np.zeros((len(texts), len(model.langs)))

    def add(parts: list[tuple[int, bytes]]) -> None:
        x = model.symbol[np.frombuffer(b"".join(p for _, p in parts), np.uint8)]
        state = model.state[(x[:-3] * a + x[1:-2]) * a + x[2:-1]].astype(np.int64)
        bits = model.cost[state * a + x[3:]]
        at = 0
        for r, p in parts:
            out[r] += bits[at : at + len(p) - ORDER].sum(axis=0, dtype=np.float64)
            at += len(p)

    waiting: list[tuple[int, bytes]] = []
    size = 0
    for r, t in enumerate(texts):
        data = PAD + (t or "").lower().encode("utf-8", "replace")
        for at in range(ORDER, len(data), PIECE):
            waiting.append((r, data[at - ORDER : at + PIECE]))
            size += len(waiting[-1][1])
            if size >= PIECE:
                add(waiting)
                waiting, size = [], 0
    if waiting:
        add(waiting)
    return out


def held_out(ident: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(ident.cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def fit(docs: DataFrame, per_lang: int = 500, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", seed: int = 5) -> Model | None:
    """Train on documents that are not held out and whose language is known, about
    `per_lang` of each language: the bound of the sample, chosen by a hash of id and text."""
    rows = docs.where(~held_out(F.col(id_col))).select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")).where("lang is not null and text is not null and text != ''")
    sizes = rows.groupBy("lang").agg(F.count("*").alias("rows"))  # one row a language
    draw = F.pmod(F.xxhash64(F.lit(seed), "i", F.col("text").substr(1, 64)), F.lit(1 << 30)) / float(1 << 30)
    sample = rows.join(F.broadcast(sizes), "lang").where(draw * F.col("rows") < per_lang)
    got = gram_counts(sample).toPandas()
    if got.empty:
        return None
    return train({lang: (g["gram"].to_numpy(), g["n"].to_numpy()) for lang, g in got.groupby("lang")})


def predict(docs: DataFrame, model: Model | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, held_out, lang_pred, score, bits_per_byte), one row per row of docs.

    lang_pred has the shortest code length, ties go to the first in alphabetic order; score is
    its posterior under equal priors, and bits_per_byte its code length a byte. A text that is
    null or has no letter, or any text where nothing was learned, is `und` with score 0. Null
    ids and repeated rows are kept; an empty table gives an empty result. Other columns are
    ignored, whatever their names.
    """
    given = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = given.value
        for whole in batches:
            for s in range(0, whole.num_rows, 512):
                b = whole.slice(s, 512)
                texts = [x.as_py() for x in b.column(1)]
                able = [m is not None and t is not None and _LETTER.search(t) is not None for t in texts]
                langs, score, rate = ["und"] * len(texts), [0.0] * len(texts), [None] * len(texts)
                if any(able):
                    bits = code_lengths(m, texts)
                    best = bits.argmin(axis=1)
                    low = bits.min(axis=1, keepdims=True)
                    share = 1 / np.exp2(np.maximum(low - bits, -1000)).sum(axis=1)
                    for r in np.nonzero(able)[0]:
                        langs[r], score[r], rate[r] = m.langs[best[r]], float(share[r]), float(low[r, 0]) / len(texts[r].lower().encode("utf-8", "replace"))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(langs, pa.string()), pa.array(score, pa.float64()), pa.array(rate, pa.float64())], names=["doc_id", "lang_pred", "score", "bits_per_byte"])

    made = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("t")).mapInArrow(run, "doc_id long, lang_pred string, score double, bits_per_byte double")
    return made.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "bits_per_byte")
