"""The server's whole computation: balls, pruning, matchings, shapes, mappings, messages."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..operators import candidates, dominance, mappings, matchings, shapes, verify
from ..operators.candidates import Balls
from ..operators.graph import LabeledGraph, cut_lineage
from ..operators.package import EncryptedQuery


@dataclass(frozen=True)
class Switches:
    quota: str = "reject"
    dominance: str | None = "count"
    cache: str = "iso"
    delta: int = 5
    policy: str = "maximal"
    use_twins: bool = True
    dedupe_masks: bool = False
    limit: int = 100_000


FEW = 4_000  # messages that the client takes at once, about a megabyte; more stay a table


@dataclass
class Run:
    """Results of the stages for one set of anchors, and what each took in ms. Balls, pruned
    balls, matchings and shapes are materialised, as later stages use them several times;
    mappings and messages are lazy."""

    balls: Balls
    pruned: Balls
    shipped: Balls
    sets: DataFrame
    shapes: DataFrame
    mapped: DataFrame
    messages: DataFrame
    ms: dict[str, float]

    def sizes(self) -> dict[str, int]:
        balls, inside = self.balls.vertices.agg(F.count_distinct("s"), F.count("*")).first()
        return {
            "balls": balls, "ball_vertices": inside, "pruned_vertices": self.pruned.vertices.count(), "shipped": self.shipped.vertices.select("s").distinct().count(),
            "sets": self.sets.count(), "shapes": self.shapes.count(),
        }


@dataclass
class Report:
    """Counts and times of a run."""

    counts: dict[str, int] = field(default_factory=dict)
    ms: dict[str, float] = field(default_factory=dict)
    batches: int = 0
    hit: bool | None = None


def stages(graph: LabeledGraph, eq: EncryptedQuery, sw: Switches = Switches(), seeds: DataFrame | None = None, order: str | None = None) -> Run:
    """From anchors to messages."""
    t0 = time.perf_counter()
    cs = candidates.balls(graph, eq, sw.quota, seeds).materialized()
    pruned = dominance.prune(cs, eq, sw.dominance).materialized() if sw.dominance else cs
    t1 = time.perf_counter()
    inside, ship = candidates.split_overflow(pruned, eq, sw.limit)
    perms = shapes.permutation_table(graph.edges.sparkSession, eq.labels)
    sequential = sw.cache == "sub" and sw.policy == "sequential"
    sets = cut_lineage(matchings.enumerate_sets(inside, eq, order or ("degree" if sequential else None)))
    if sw.cache == "off":
        codes = sets.select(F.col("edge_mask").alias("code"))
    else:
        codes = cut_lineage(shapes.cache(shapes.perm_code(sets, perms), perms, sw.cache, sw.delta, eq.m, sw.policy))
    mapped = mappings.enumerate_mappings(codes, perms, eq.labels, sw.use_twins)
    if sw.dedupe_masks:
        mapped = mapped.dropDuplicates(["mapped_mask"])
    t2 = time.perf_counter()
    return Run(cs, pruned, ship, sets, codes, mapped, verify.verify(mapped, eq), {"balls_ms": 1000 * (t1 - t0), "match_ms": 1000 * (t2 - t1)})


def anchor_batches(graph: LabeledGraph, eq: EncryptedQuery, n: int) -> list[DataFrame]:
    """Anchors dealt by a hash into n batches. The schedule depends on graph and labels only."""
    all_of = candidates.anchors(graph, eq)
    return [all_of.where(F.pmod(F.xxhash64("s"), F.lit(n)) == k) for k in range(n)] if n > 1 else [all_of]


def run(
    graph: LabeledGraph,
    eq: EncryptedQuery,
    sw: Switches = Switches(),
    read: Callable[[DataFrame | list[Row]], bool] | None = None,
    match_shipped: Callable[[DataFrame, DataFrame], bool] | None = None,
    stop: str | int = "never",
    batches: int = 1,
    counted: bool = False,
) -> Report:
    """Run in batches of anchors. `read` and `match_shipped` stand for the client, who sees a
    batch's messages and shipped balls and answers whether one hits. stop="first_hit" ends
    after the batch with the first hit, a number after so many batches beyond it. `counted`
    adds the sizes of all stages, counted outside the times."""
    out, left = Report(), None
    for seeds in anchor_batches(graph, eq, batches):
        r = stages(graph, eq, sw, seeds)
        t1 = time.perf_counter()
        sent = r.messages.take(FEW + 1)
        messages = sent if len(sent) <= FEW else cut_lineage(r.messages)
        t2 = time.perf_counter()
        hit = bool(read(messages)) if read else None
        t3 = time.perf_counter()
        if match_shipped and not hit and r.shipped.vertices.limit(1).count():
            hit = match_shipped(r.shipped.vertices, r.shipped.edges)
        sums = (len(sent), sum(m["packed"] for m in sent)) if messages is sent else messages.agg(F.count("*"), F.sum("packed")).first()
        sizes = {"messages": sums[0], "mappings": sums[1], "bytes": sums[0] * eq.width} | (r.sizes() if counted else {})
        for name, n in sizes.items():
            out.counts[name] = out.counts.get(name, 0) + n
        for name, ms in (("balls_ms", r.ms["balls_ms"]), ("match_ms", r.ms["match_ms"] + 1000 * (t2 - t1)), ("decrypt_ms", 1000 * (t3 - t2))):
            out.ms[name] = out.ms.get(name, 0.0) + ms
        out.batches += 1
        out.hit = hit if out.hit is None else (out.hit or bool(hit))
        if out.hit and stop != "never":
            left = (0 if stop == "first_hit" else int(stop)) if left is None else left - 1
            if left <= 0:
                break
    out.ms["server_ms"] = out.ms["balls_ms"] + out.ms["match_ms"]
    return out
