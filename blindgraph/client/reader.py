"""Reading of answers: messages, and balls shipped for plain matching."""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..functions import slots
from ..operators import ball_rows
from ..plans import exact
from .cipher import ClientKey, residue, residue_column
from .query import QueryGraph


def read(messages: DataFrame, key: ClientKey) -> DataFrame:
    """messages with `hit`: under scheme A a residue of zero, under B any other."""
    left = messages.withColumn("residue", residue_column(key, "value", "factors"))
    hit = F.when(F.col("scheme") == "A", F.col("residue") == 0).otherwise(F.col("residue") != 0)
    return left.select("msg_id", "scheme", "factors", "packed", hit.alias("hit"))


def verdict(messages: DataFrame | list[Row], key: ClientKey) -> bool:
    """True if any message hits; no message is no match, under either scheme. Messages that
    have been received already are read here, without a job."""
    if isinstance(messages, list):
        left = ((r["scheme"], residue(key, bytes(r["value"]), r["factors"])) for r in messages)
        return any((x == 0) == (scheme == "A") for scheme, x in left)
    return bool(read(messages, key).agg(F.coalesce(F.bool_or("hit"), F.lit(False))).first()[0])


def match_shipped(vertices: DataFrame, edges: DataFrame, q: QueryGraph) -> bool:
    """Plain matching in balls that the server has shipped."""
    return exact.join_in_balls(vertices, edges, q).limit(1).count() > 0


def holds(label: Mapping[int, int], near: Mapping[int, set[int]], q: QueryGraph, order: Sequence[int]) -> bool:
    """Whether a ball (labels and neighbours of its vertices) has a mapping of the query; the
    search ends at the first."""
    beside = slots.neighbours(q.m, q.mask)

    def rest(found: dict[int, int]) -> bool:
        if len(found) == q.m:
            return True
        u = order[len(found)]
        known = sorted((near[found[w]] for w in beside[u] if w in found), key=len)
        fit = set.intersection(*known) if known else label
        return any(rest({**found, u: v}) for v in fit if label[v] == q.labels[u] and v not in found.values())

    return rest({})


def match_balls(rows: DataFrame, queries: Mapping[str, QueryGraph]) -> DataFrame:
    """(qid) of the queries that have a mapping in a shipped ball, of all their balls' rows (qid,
    s, v, label, near). The client takes one ball at a time."""
    given = rows.sparkSession.sparkContext.broadcast({qid: (q, exact.join_order(q)) for qid, q in queries.items()})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: set[str] = set()
        for qid, _, t in ball_rows.gathered(batches):
            if qid in done:
                continue
            ids = t.column("v").to_pylist()
            label = dict(zip(ids, t.column("label").to_pylist(), strict=True))
            near = dict(zip(ids, map(set, t.column("near").to_pylist()), strict=True))
            if holds(label, near, *given.value[qid]):
                done.add(qid)
                yield pa.RecordBatch.from_arrays([pa.array([qid])], names=["qid"])

    dealt = rows.select("qid", "s", "v", "label", "near").repartition("qid", "s").sortWithinPartitions("qid", "s")
    return dealt.mapInArrow(run, "qid string").distinct()
