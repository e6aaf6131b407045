"""Exact plain matching: oracles of the private path, and reference timings."""

from __future__ import annotations

import itertools
from collections.abc import Mapping
from typing import TYPE_CHECKING

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import slots
from ..operators.graph import LabeledGraph, cut_lineage

if TYPE_CHECKING:
    from ..client.query import QueryGraph


def join_order(q: QueryGraph, histogram: dict[int, int] | None = None) -> list[int]:
    """A connected order of query vertices, rarest label first."""
    rare = histogram or {}
    near = slots.neighbours(q.m, q.mask)
    order = [min(range(q.m), key=lambda v: (rare.get(q.labels[v], 0), -len(near[v]), v))]
    while len(order) < q.m:
        reach = {v for u in order for v in near[u]} - set(order)
        order.append(min(reach, key=lambda v: (-len(near[v] & set(order)), rare.get(q.labels[v], 0), v)))
    return order


def join_plan(graph: LabeledGraph, q: QueryGraph, histogram: dict[int, int] | None = None) -> DataFrame:
    """(u0, u1, ...): all mappings, one equi-join with the edges a query vertex."""
    edges = graph.edges
    order = join_order(q, histogram)
    first = order[0]
    out = graph.vertices.where(F.col("label") == q.labels[first]).select(F.col("id").alias(f"u{first}"))
    near, done = slots.neighbours(q.m, q.mask), [first]
    for v in order[1:]:
        known = [u for u in done if u in near[v]]
        u = known[0]
        step = edges.where((F.col("src_label") == q.labels[u]) & (F.col("dst_label") == q.labels[v])).select(F.col("src").alias(f"u{u}"), F.col("dst").alias(f"u{v}"))
        out = out.join(step, f"u{u}")
        for w in known[1:]:
            close = edges.where((F.col("src_label") == q.labels[w]) & (F.col("dst_label") == q.labels[v])).select(F.col("src").alias(f"u{w}"), F.col("dst").alias(f"u{v}"))
            out = out.join(close, [f"u{w}", f"u{v}"], "left_semi")
        for w in done:
            if q.labels[w] == q.labels[v]:
                out = out.where(F.col(f"u{w}") != F.col(f"u{v}"))
        done.append(v)
    return out.select(*[f"u{v}" for v in range(q.m)])


def join_in_balls(vertices: DataFrame, edges: DataFrame, q: QueryGraph) -> DataFrame:
    """Mappings inside balls: (s, u0, ...)."""
    order, near, done = join_order(q), slots.neighbours(q.m, q.mask), []
    out = None
    for v in order:
        if out is None:
            out = vertices.where(F.col("label") == q.labels[v]).select("s", F.col("v").alias(f"u{v}"))
        else:
            known = [u for u in done if u in near[v]]
            for n, u in enumerate(known):
                step = edges.where((F.col("a_label") == q.labels[u]) & (F.col("b_label") == q.labels[v])).select("s", F.col("a").alias(f"u{u}"), F.col("b").alias(f"u{v}"))
                out = out.join(step, ["s", f"u{u}"] if n == 0 else ["s", f"u{u}", f"u{v}"], "inner" if n == 0 else "left_semi")
            for w in done:
                if q.labels[w] == q.labels[v]:
                    out = out.where(F.col(f"u{w}") != F.col(f"u{v}"))
        done.append(v)
    return out


def candidate_lists(graph: LabeledGraph, q: QueryGraph, rounds: int | None = None) -> DataFrame:
    """(u, v): data vertices that may stand for query vertex u: right label, degree as large,
    and, round by round until nothing changes, for every query neighbour a neighbour among its
    candidates. If given, `rounds` are the most to take."""
    near = slots.neighbours(q.m, q.mask)
    wanted = F.array(*[F.struct(F.lit(u).alias("u"), F.lit(q.labels[u]).alias("label"), F.lit(len(near[u])).alias("degree")) for u in range(q.m)])
    held = graph.vertices.where(F.col("label").isin(list(set(q.labels)))).withColumn("w", F.explode(wanted)).where("w.label = label and w.degree <= degree").select("w.u", F.col("id").alias("v"))
    held = cut_lineage(held)
    need = F.create_map(*[x for u in range(q.m) for x in (F.lit(u), F.lit(len(near[u])))])
    links = F.create_map(*[x for u in range(q.m) for x in (F.lit(u), F.array(*map(F.lit, sorted(near[u]))))])
    edges = graph.restricted(list(set(q.labels))).select("src", "dst")
    left = held.count()
    for _ in itertools.count() if rounds is None else range(rounds):
        # each candidate tells its data neighbours, under every query neighbour, that it is there
        told = held.select(F.col("u").alias("by"), F.col("v").alias("src"), F.explode(links[F.col("u")]).alias("u")).join(edges, "src")
        full = told.groupBy("u", F.col("dst").alias("v")).agg(F.count_distinct("by").alias("n")).where(F.col("n") == need[F.col("u")])
        held = cut_lineage(held.join(full.select("u", "v"), ["u", "v"], "left_semi"))
        if (now := held.count()) == left:
            break
        left = now
    return held


def refine_then_join(graph: LabeledGraph, q: QueryGraph, rounds: int | None = None) -> DataFrame:
    """(u0, ...): mappings, joined among refined candidates only."""
    held = candidate_lists(graph, q, rounds)
    out = join_plan(graph, q)
    for u in range(q.m):
        out = out.join(held.where(F.col("u") == u).select(F.col("v").alias(f"u{u}")), f"u{u}", "left_semi")
    return out.select(*[f"u{v}" for v in range(q.m)])


def _tables(spark: SparkSession, queries: Mapping[str, QueryGraph]) -> tuple[DataFrame, DataFrame]:
    """(qid, u, label, degree) and (qid, u, w) of the queries' vertices and edges, both ways."""
    vertices, edges = [], []
    for qid, q in queries.items():
        near = slots.neighbours(q.m, q.mask)
        vertices += [(qid, u, q.labels[u], len(near[u])) for u in range(q.m)]
        edges += [(qid, u, w) for u in range(q.m) for w in near[u]]
    return F.broadcast(spark.createDataFrame(vertices, "qid string, u int, label int, need int")), F.broadcast(spark.createDataFrame(edges, "qid string, u int, w int"))


def refine_batch(graph: LabeledGraph, queries: Mapping[str, QueryGraph]) -> DataFrame:
    """(qid, u, v): candidate lists of many queries, refined until nothing changes."""
    vertices, links = _tables(graph.vertices.sparkSession, queries)
    held = cut_lineage(graph.vertices.join(vertices, "label").where("degree >= need").select("qid", "u", F.col("id").alias("v")))
    edges = graph.restricted(sorted({x for q in queries.values() for x in q.labels})).select("src", "dst")
    left = held.count()
    while True:
        told = held.join(links, ["qid", "u"]).select("qid", F.col("u").alias("by"), F.col("w").alias("u"), F.col("v").alias("src")).join(edges, "src")
        full = told.groupBy("qid", "u", F.col("dst").alias("v")).agg(F.count_distinct("by").alias("n")).join(vertices.select("qid", "u", "need"), ["qid", "u"]).where("n = need")
        held = cut_lineage(held.join(full.select("qid", "u", "v"), ["qid", "u", "v"], "left_semi"))
        if (now := held.count()) == left:
            return held
        left = now


def match_batch(graph: LabeledGraph, queries: Mapping[str, QueryGraph], held: DataFrame | None = None) -> DataFrame:
    """(qid, found): all mappings of many queries, one join with the edges a step for all of
    them; `held` restricts the candidates. `found` is in the order of the queries' joins."""
    spark, steps = graph.vertices.sparkSession, []
    for qid, q in queries.items():
        order, near = join_order(q), slots.neighbours(q.m, q.mask)
        for k, u in enumerate(order):
            known = [order.index(w) for w in near[u] if w in order[:k]]
            steps.append((qid, k, u, q.labels[u], known[0] if known else -1, known[1:], q.m))
    plan = spark.createDataFrame(steps, "qid string, k int, u int, label int, anchor int, others array<int>, m int")
    edges = graph.restricted(sorted({x for q in queries.values() for x in q.labels}))
    rows, done = None, None
    for k in range(max(q.m for q in queries.values())):
        step = F.broadcast(plan.where(F.col("k") == k).drop("k"))
        if rows is None:
            rows = graph.vertices.join(step, "label").select("qid", F.array("id").alias("found"), "m", "u")
        else:
            grown = rows.drop("u").join(step.drop("m"), "qid").withColumn("src", F.get("found", F.col("anchor")))
            grown = grown.join(edges.select("src", "dst", F.col("dst_label").alias("label")), ["src", "label"]).where(~F.array_contains("found", F.col("dst")))
            asked = grown.where("size(others) > 0").select("qid", "m", "u", "found", "dst", F.size("others").alias("n"), F.explode("others").alias("o"))
            met = asked.withColumn("src", F.get("found", F.col("o"))).join(edges.select("src", "dst"), ["src", "dst"], "left_semi")
            closed = met.groupBy("qid", "m", "u", "found", "dst", "n").agg(F.count("*").alias("met")).where("met = n")
            free = grown.where("size(others) = 0")
            rows = free.select("qid", "m", "u", "found", "dst").unionByName(closed.select("qid", "m", "u", "found", "dst")).select("qid", F.array_append("found", F.col("dst")).alias("found"), "m", "u")
        if held is not None:
            rows = rows.withColumn("v", F.element_at("found", -1)).join(held, ["qid", "u", "v"], "left_semi")
        rows = cut_lineage(rows.select("qid", "found", "m"))
        full = rows.where(F.col("m") == k + 1).select("qid", "found")
        done = full if done is None else done.unionByName(full)
        rows = rows.where(F.col("m") > k + 1)
    return done


def all_assignments(graph: LabeledGraph, labels: tuple[int, ...]) -> DataFrame:
    """One row, n: how many injective label-preserving assignments the whole graph has, which
    is what a server without any localisation would have to verify."""
    counts = [F.count_if(F.col("label") == x).alias(f"n{k}") for k, x in enumerate(sorted(set(labels)))]
    product = F.lit(1).cast("decimal(38,0)")
    for k, x in enumerate(sorted(set(labels))):
        for i in range(labels.count(x)):
            product = (product * F.greatest(F.lit(0), F.col(f"n{k}") - i)).cast("decimal(38,0)")
    return graph.vertices.agg(*counts).select(product.alias("n"))


def enumerate_all(graph: LabeledGraph, labels: tuple[int, ...], limit: int | None = None) -> DataFrame:
    """(u0, ...): these assignments themselves, all of them, though exponential in number. With
    a limit more of them are an error instead. The first vertex is dealt over all shuffle
    partitions, as a few small partitions make many rows."""
    if limit is not None and (n := int(all_assignments(graph, labels).first()[0])) > limit:
        raise ValueError(f"{n} assignments, more than {limit}")
    out = None
    for k, x in enumerate(labels):
        one = graph.vertices.where(F.col("label") == x).select(F.col("id").alias(f"u{k}"))
        out = one.repartition(int(one.sparkSession.conf.get("spark.sql.shuffle.partitions")), "u0") if out is None else out.crossJoin(one)
        for j in range(k):
            if labels[j] == x:
                out = out.where(F.col(f"u{j}") != F.col(f"u{k}"))
    return out
