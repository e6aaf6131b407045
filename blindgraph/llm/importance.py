"""Quality by importance resampling: the ratio of hashed n-gram models of target and raw
text weighs each document, and Gumbel top-k samples by these weights.

The raw model counts every document. The target model counts documents labelled good, at
most `fit_rows` of them, chosen by a hash of their id. Both are smoothed by a few counts a
bucket.
Up to `fit_rows` other documents of either label set the sample's size: the number of
documents whose log weight reaches the value that best separates good from bad.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import stored

BUCKETS = 1 << 16
PIECE = 1 << 20
CACHE = 500_000

_TOKEN = re.compile(r"\w+|[^\w\s]+")


class Features(dict):
    """Hashes of words, remembered; a text gives its buckets of words and word pairs."""

    def __missing__(self, word: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word.encode("utf-8", "replace"), 1)
        return h

    def of(self, text: str | None) -> Iterator[np.ndarray]:
        """Buckets, a bounded piece of the text at a time."""
        text, at, last = text or "", 0, None
        while at < len(text):
            end = at + PIECE
            while end < len(text) and not text[end].isspace() and end < at + 2 * PIECE:
                end += 1
            words = _TOKEN.findall(text[at:end].lower())
            at = end
            h = np.fromiter(map(self.__getitem__, words), np.uint64, len(words))
            if not len(h):
                continue
            with np.errstate(over="ignore"):
                chain = h if last is None else np.concatenate([last, h])
                pair = (chain[:-1] * np.uint64(0x9E3779B97F4A7C15) ^ chain[1:]) * np.uint64(0xC2B2AE3D27D4EB4F)
            last = h[-1:]
            yield (np.concatenate([h, pair]) >> np.uint64(48)).astype(np.int64)


def _counted(docs: DataFrame) -> DataFrame:
    """(bucket, raw, target): how often all documents, and the target's, have each bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features, counts = Features(), np.zeros((2, BUCKETS), np.int64)
        for b in batches:
            for text, good in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                for x in features.of(text.as_py()):
                    got = np.bincount(x, minlength=BUCKETS)
                    counts[0] += got
                    if good:
                        counts[1] += got
        at = np.nonzero(counts[0])[0]
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(counts[0, at]), pa.array(counts[1, at])], names=["bucket", "raw", "target"])

    made = docs.select("text", "good").mapInArrow(run, "bucket int, raw long, target long")
    return made.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target"))


def log_ratios(raw: np.ndarray, target: np.ndarray, smooth: float) -> np.ndarray:
    """Log of target over raw probability of each bucket. Both models are smoothed by `smooth`
    counts a bucket, on the scale of the target, so that rare buckets say little."""
    if not target.sum():
        return np.zeros(len(raw))
    return np.log((target + smooth) / (raw * (target.sum() / raw.sum()) + smooth))


def _weighed(docs: DataFrame, log_ratio: np.ndarray) -> DataFrame:
    """docs, whose last column is the text, with column _log_weight."""
    given = docs.sparkSession.sparkContext.broadcast(log_ratio)
    names = [*docs.columns, "_log_weight"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features, ratio = Features(), given.value
        for b in batches:
            out = [sum((float(ratio[x].sum()) for x in features.of(t.as_py())), 0.0) for t in b.column(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.float64())], names=names)

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField("_log_weight", T.DoubleType())]))


def gumbel(ident: Column, seed: int) -> Column:
    """Standard Gumbel noise from a hash of the id."""
    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), ident), 11) + F.lit(0.5)) / F.lit(float(1 << 53))
    return -F.log(-F.log(u))


def kth_largest(df: DataFrame, column: str, k: int) -> float:
    """The k-th largest value, found by narrowing a histogram of 1,024 bins; the driver sees
    bins only, and at most 1,000 values in the end. Values must be finite."""
    lo, hi = df.agg(F.min(column), F.max(column)).first()
    value = F.col(column)
    while True:
        if lo >= hi:
            return hi
        inside = df.where(value.between(lo, hi))
        width = (hi - lo) / 1024
        place = F.least(F.lit(1023), F.floor((value - lo) / width)).cast("int")
        bins = inside.groupBy(place.alias("bin")).agg(F.count("*").alias("n"), F.min(value).alias("low"), F.max(value).alias("high")).orderBy(F.desc("bin")).collect()
        for b in bins:
            if k <= b["n"]:
                break
            k -= b["n"]
        lo, hi = b["low"], b["high"]
        if b["n"] <= 1000:
            return sorted((r[0] for r in df.where(value.between(lo, hi)).select(column).collect()), reverse=True)[k - 1]


def _best_cut(weights: np.ndarray, good: np.ndarray) -> float:
    """The middle of the gap that best balances kept good and rejected bad rows."""
    order = np.argsort(weights, kind="stable")
    w, g = weights[order], good[order]
    kept = 1 - np.concatenate([[0], np.cumsum(g)]) / g.sum()
    gone = np.concatenate([[0], np.cumsum(~g)]) / (~g).sum()
    score = kept + gone
    score[1:-1][w[1:] == w[:-1]] = -1
    at = int(np.argmax(score))
    return -np.inf if at == 0 else w[-1] + 1 if at == len(w) else float(w[at - 1] + w[at]) / 2


@dataclass(frozen=True)
class Sample:
    """What decides which documents are kept: the model, and the least key."""

    log_ratio: np.ndarray
    least: float
    seed: int


def fit(
    docs: DataFrame,
    labels: DataFrame,
    fit_rows: int = 20_000,
    id_col: str = "doc_id",
    text_col: str = "text",
    good: str = "quality = 1",
    bad: str = "quality = 0",
    seed: int = 11,
    size: int | None = None,
    smooth: float = 5.0,
) -> tuple[Sample, DataFrame]:
    """The sample's rule, and (doc_id, log_weight, key) of all rows. Without `size` the
    labelled documents set it; without labels of both kinds nothing is rejected."""
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    # At most 3 * fit_rows labelled ids: a bound of the parameter, so they may be broadcast.
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.expr(good).alias("good"), F.expr(bad).alias("bad")).where("doc_id is not null and (good or bad)")
    known = known.groupBy("doc_id").agg(F.max("good").alias("good"))
    order = F.xxhash64(F.lit(seed), "doc_id")
    spare = F.pmod(F.xxhash64(F.lit(seed + 1), "doc_id"), F.lit(2)) == 1  # not in the target model
    sets = {"target": known.where(F.col("good") & ~spare), "good": known.where(F.col("good") & spare), "bad": known.where(~F.col("good"))}
    picked = [(r["doc_id"], use) for use, rows_of in sets.items() for r in rows_of.orderBy(order, "doc_id").limit(fit_rows).collect()]
    marked = F.broadcast(spark.createDataFrame(picked, "doc_id long, use string").coalesce(1))
    counts = _counted(rows.join(marked, "doc_id", "left").withColumn("good", F.coalesce(F.col("use") == "target", F.lit(False)))).toPandas()  # at most BUCKETS rows
    raw, target = np.zeros(BUCKETS), np.zeros(BUCKETS)
    raw[counts["bucket"]], target[counts["bucket"]] = counts["raw"], counts["target"]
    ratio = log_ratios(raw, target, smooth)
    weighed = stored(_weighed(rows, ratio).select("doc_id", F.col("_log_weight").alias("log_weight"), _key("doc_id", "_log_weight", seed).alias("key")))

    def rule(least: float) -> tuple[Sample, DataFrame]:
        return Sample(ratio, least, seed), weighed

    if size is None:
        # one row a labelled id, at most 2 * fit_rows; of rows that repeat an id the largest weight
        seen = weighed.join(marked, "doc_id").where("use != 'target'").groupBy("doc_id", "use").agg(F.max("log_weight").alias("log_weight")).toPandas()
        flags = (seen["use"] == "good").to_numpy()
        if flags.all() or not flags.any():
            return rule(-np.inf)
        size = weighed.where(F.col("log_weight") >= _best_cut(seen["log_weight"].to_numpy(), flags)).count()
    if size <= 0:
        return rule(np.inf)
    if size >= weighed.count():
        return rule(-np.inf)
    return rule(kth_largest(weighed, "key", size))


def _key(ident: str, log_weight: str, seed: int) -> Column:
    return F.col(log_weight) + gumbel(F.col(ident).cast("long"), seed)


def resample(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """(doc_id, log_weight, key, kept), one row per row of docs: kept marks the sample.

    key is the log weight plus Gumbel noise from a hash of the id; the `size` largest keys
    are kept, and ties with the last of them. Options are those of `fit`. A null or empty text
    weighs 0 in log terms; rows with a null id stay rows of their own, but share one draw of the
    noise, as rows that repeat an id do; labels that are null, of no
    document, or repeated do no harm; an empty table gives an empty result. Other columns are
    ignored, whatever their names.
    """
    sample, weighed = fit(docs, labels, **options)
    return weighed.withColumn("kept", F.col("key") >= F.lit(sample.least))


def keep_sample(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of docs that `resample` keeps, all columns, without a join: the rule is
    applied where the row is."""
    sample, _ = fit(docs, labels, id_col=id_col, text_col=text_col, **options)
    carried = docs.withColumn("_weigh", F.col(text_col).cast("string"))
    return _weighed(carried, sample.log_ratio).where(_key(id_col, "_log_weight", sample.seed) >= F.lit(sample.least)).select(*docs.columns)
