"""Query workloads grown from a graph, and their false twins. Choices follow hashes."""

from __future__ import annotations

from typing import TYPE_CHECKING

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..client.query import QueryGraph
from ..operators.graph import LabeledGraph, cut_lineage

if TYPE_CHECKING:
    from collections.abc import Iterable, Sequence


BROADCAST = 100_000


def _draw(*parts: Column | str | int) -> Column:
    """A repeatable order: the MD5 of the parts, which any SQL engine can make as well."""
    return F.md5(F.concat_ws("|", *[F.lit(str(p)) if isinstance(p, int) else F.col(p).cast("string") for p in parts]).cast("binary"))


def _few(df: DataFrame, rows: int) -> DataFrame:
    """The table, marked for broadcast if it has few rows at most, so that a join with the
    edges leaves these where they are."""
    return F.broadcast(df) if rows <= BROADCAST else df


def _held(df: DataFrame, rows: int) -> DataFrame:
    """The table worked out: few rows are held by the client, whose workload they are, more are
    checkpointed."""
    return df.sparkSession.createDataFrame(df.collect(), df.schema) if rows <= BROADCAST else cut_lineage(df)


def grow_levels(graph: LabeledGraph, kinds: Sequence[str], top: int, count: int, seed: int = 42) -> list[DataFrame]:
    """Tables (kind, qid, members) of 1, 2, ... `top` vertices grown from `count` start vertices,
    each the beginning of the next. bfs takes the next vertex beside the earliest member with a
    new neighbour, dfs beside the latest. A start vertex in too small a component drops out. All
    kinds grow in one pass over the edges a level."""
    for kind in kinds:
        if kind not in ("bfs", "dfs"):
            raise ValueError(f"kind {kind!r}")
    start = graph.vertices.orderBy(_draw(seed, "id"), "id").limit(count)
    most = count * len(kinds)
    levels = [_held(start.select(F.explode(F.lit(list(kinds))).alias("kind"), F.col("id").alias("qid"), F.array("id").alias("members")), most)]
    edges = graph.edges.select("src", "dst")
    side = F.when(F.col("kind") == "bfs", F.col("pos")).otherwise(-F.col("pos"))
    for _ in range(top - 1):
        held = levels[-1].select("kind", "qid", "members", F.posexplode("members").alias("pos", "src"))
        step = edges.join(_few(held, most * top), "src").where(~F.array_contains("members", F.col("dst")))
        pick = step.groupBy("kind", "qid", "members").agg(F.min_by("dst", F.struct(side, _draw(seed, "qid", "dst"), "dst")).alias("next"))
        # a few rows a start vertex, used for the next level and for their own size
        levels.append(_held(pick.select("kind", "qid", F.array_append("members", F.col("next")).alias("members")), most))
    return levels


def grow_members(graph: LabeledGraph, kind: str, n: int, count: int, seed: int = 42) -> DataFrame:
    """(qid, members) of n vertices."""
    return grow_levels(graph, [kind], n, count, seed)[-1].drop("kind")


def grow_sizes(graph: LabeledGraph, kinds: Sequence[str], sizes: Iterable[int], count: int, seed: int = 42) -> dict[str, QueryGraph]:
    """Queries kind-n-start of all kinds and sizes, with the graph's labels and all induced edges, in the
    order of growth. They are the client's and few, so they are collected."""
    sizes = sorted(sizes)
    level, grown = grow_levels(graph, kinds, sizes[-1], count, seed), None
    for n in sizes:
        one = level[n - 1].select("kind", F.lit(n).alias("n"), "qid", "members")
        grown = one if grown is None else grown.unionByName(one)
    grown = _held(grown, count * len(sizes) * len(kinds))
    most = count * sum(sizes) * len(kinds)
    placed = grown.select("kind", "n", "qid", F.posexplode("members").alias("i", "id"))
    named = {(r["kind"], r["n"], r["qid"], r["i"]): r["label"] for r in graph.vertices.select("id", "label").join(_few(placed, most), "id").collect()}
    met = graph.edges.select("src", "dst").join(_few(placed.withColumnRenamed("id", "src"), most), "src")
    ends = _few(placed.select("kind", "n", "qid", F.col("i").alias("j"), F.col("id").alias("dst")), most)
    edges: dict[tuple[str, int, int], list] = {}
    for r in met.join(ends, ["kind", "n", "qid", "dst"]).where("i < j").select("kind", "n", "qid", "i", "j").collect():
        edges.setdefault((r["kind"], r["n"], r["qid"]), []).append((r["i"], r["j"]))
    return {f"{kind}{n}-{k}": QueryGraph.of([named[kind, n, k, i] for i in range(n)], e) for (kind, n, k), e in sorted(edges.items())}


def grow(graph: LabeledGraph, kind: str, n: int, count: int, seed: int = 42) -> dict[str, QueryGraph]:
    """Queries of n vertices; at most `count`."""
    return grow_sizes(graph, [kind], [n], count, seed)


def one_edge_more(q: QueryGraph) -> QueryGraph | None:
    """The query with the first slot pair that is not an edge made one; none if it is complete."""
    s = q.in_slots()
    for i in range(s.m):
        for j in range(i + 1, s.m):
            if (i, j) not in s.edges:
                return QueryGraph.of(s.labels, [*s.edges, (i, j)])
    return None


def false_twin(q: QueryGraph, matches: callable) -> QueryGraph | None:
    """The same labels with one edge more, for which `matches` says there is no mapping."""
    for i in range(q.m):
        for j in range(i + 1, q.m):
            if (i, j) not in q.edges:
                twin = QueryGraph.of(q.labels, [*q.edges, (i, j)])
                if not matches(twin):
                    return twin
    return None


#: Patterns by name, edges and degree labels.
PATTERNS = {
    "path3": ("01 12", (1, 2, 3)),
    "triangle": ("01 12 02", (2, 3, 4)),
    "path4": ("01 12 23", (1, 3, 2, 4)),
    "paw": ("01 02 12 13", (2, 4, 3, 3)),
    "paw_same": ("01 02 12 13", (3, 4, 3, 3)),
    "star4": ("01 02 03", (6, 3, 3, 4)),
    "cycle4": ("01 12 23 03", (3, 4, 3, 4)),
    "diamond": ("01 12 23 03 02", (4, 3, 4, 3)),
    "k4": ("01 02 03 12 13 23", (3, 3, 4, 4)),
    "path5": ("01 12 23 34", (2, 3, 4, 3, 2)),
}


def pattern(name: str) -> QueryGraph:
    edges, labels = PATTERNS[name]
    return QueryGraph.of(labels, [(int(e[0]), int(e[1])) for e in edges.split()])


def patterns(names: Iterable[str] = PATTERNS) -> dict[str, QueryGraph]:
    return {n: pattern(n) for n in names}
