"""Measures of runs: per query rows, and reports by view, kind, size and scheme."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..client import query as client
from ..client import reader
from ..client.cipher import ClientKey
from ..functions.slots import permutation_count
from ..operators.graph import LabeledGraph
from . import engine

SECONDS_A_BYTE = 8 / 1e7  # a link of 10 Mbit/s

COLUMNS = (
    "view string, kind string, size int, qid string, scheme string, answer boolean, root_height int, balls long, ball_vertices long, pruned_vertices long, shipped long, "
    "sets long, shapes long, cache_bytes long, mappings_all long, mappings long, messages long, bytes long, transfer_ms double, preprocess_ms double, decrypt_ms double, balls_ms double, match_ms double, server_ms double"
)


def measure(graph: LabeledGraph, histogram: dict[int, int], q: client.QueryGraph, key: ClientKey, sw: engine.Switches = engine.Switches(), stop: str | int = "never", batches: int = 1, **package) -> dict:
    """All measures of one query from one run: sizes at every stage, messages, times in ms."""
    t = time.perf_counter()
    root = client.choose_root(q, histogram)
    eq = client.package(q, key, root, **package)
    ready = time.perf_counter() - t
    report = engine.run(graph, eq, sw, lambda m: reader.verdict(m, key), lambda v, e: reader.match_shipped(v, e, q), stop, batches, counted=True)
    return {
        "scheme": eq.scheme, "answer": bool(report.hit), "root_height": root.height, "cache_bytes": 32 * report.counts["shapes"],
        "mappings_all": report.counts["shapes"] * permutation_count(eq.labels), **report.counts,
        "transfer_ms": 1000 * report.counts["bytes"] * SECONDS_A_BYTE, "preprocess_ms": 1000 * ready, **report.ms,
    }


def measures(spark: SparkSession, view: str, kind: str, graph: LabeledGraph, queries: dict[str, client.QueryGraph], key: ClientKey, sw: engine.Switches = engine.Switches(), **package) -> DataFrame:
    """One row of COLUMNS a query."""
    histogram = {r["label"]: r["n"] for r in graph.label_histogram().collect()}
    names = [c.split()[0] for c in COLUMNS.split(", ")]
    rows = []
    for qid, q in queries.items():
        got = {"view": view, "kind": kind, "size": q.m, "qid": qid} | measure(graph, histogram, q, key, sw, **package)
        rows.append(tuple(got[n] for n in names))
    return spark.createDataFrame(rows, COLUMNS)


def report(rows: DataFrame) -> DataFrame:
    """Means by view, kind, size and scheme, with subtotals."""
    pct = lambda part, whole: F.avg(100 * (1 - F.col(part) / F.col(whole)))
    return rows.cube("view", "kind", "size", "scheme").agg(
        F.count("*").alias("queries"),
        F.avg("server_ms").alias("server_ms"), F.avg("preprocess_ms").alias("preprocess_ms"), F.avg("decrypt_ms").alias("decrypt_ms"), F.avg("bytes").alias("bytes"),
        pct("pruned_vertices", "ball_vertices").alias("nc_pct"), pct("shapes", "sets").alias("cache_pct"), pct("mappings", "mappings_all").alias("nec_pct"),
        F.avg((F.col("shipped") > 0).cast("double") * 100).alias("overflow_pct"),
    )
