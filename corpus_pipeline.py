"""A training corpus from raw documents, in five stages.

Each stage takes what the one before has written and returns documents; the last returns
token ids. All stages work on all rows they are given.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blindgraph.llm import importance, mixing, near_copies, pieces, secrets, sentencepiece_codec
from blindgraph.llm.shared import stored, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents outside the importance sample go."""
    return importance.keep_sample(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (SimHash candidates, verified at a similarity of 0.8 on
    five-word shingles) the document with the smallest id stays. Rows without an id stay;
    rows that repeat an id stay or go together."""
    group = near_copies.near_duplicates(docs, least=0.8, words=5, radius=72, bits=256)
    gone = stored(group.where("doc_id != component_id").select("doc_id"))  # one row an id
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def secret_spans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are masked; n_chars follows the text."""
    return secrets.redact(docs).withColumn("n_chars", F.length("text").cast("long"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources are replicated towards shares by the square root of their size, and shuffled."""
    return mixing.mix(docs).select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, lang, source, ids, n_tokens, round_trip)."""
    return sentencepiece_codec.encode_documents(docs, pieces.load(), keep=("lang", "source"))


STAGES = [
    ("quality classifier", quality),
    ("SimHash near-dedup", near_duplicates),
    ("secret scans", secret_spans),
    ("mixing sources to target weights", mixture),
    ("SentencePiece encoding and decoding", tokens),
]

#: The stages' models and tokenizers have no SQL form; tests hold them against plain code.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(*COLUMNS)
    for _, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
