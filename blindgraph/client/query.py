"""Query graphs, choice of the root, encoding and the encrypted package."""

from __future__ import annotations

from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from ..functions import bounds, slots
from ..operators.package import EncryptedQuery
from .cipher import ClientKey, encrypt


@dataclass(frozen=True)
class QueryGraph:
    """labels of vertices 0..m-1, and edges as pairs of vertices; must be connected."""

    labels: tuple[int, ...]
    edges: frozenset[tuple[int, int]] = field(default_factory=frozenset)

    @staticmethod
    def of(labels: Iterable[int], edges: Iterable[tuple[int, int]]) -> QueryGraph:
        q = QueryGraph(tuple(labels), frozenset((min(e), max(e)) for e in edges))
        m = len(q.labels)
        if m < 2 or any(i == j or not (0 <= i < m and 0 <= j < m) for i, j in q.edges) or not slots.connected(m, slots.mask_of(m, q.edges)):
            raise ValueError("a query is a connected graph of two vertices or more, without loops")
        return q

    @property
    def m(self) -> int:
        return len(self.labels)

    @property
    def mask(self) -> int:
        return slots.mask_of(self.m, self.edges)

    def in_slots(self) -> QueryGraph:
        """Vertices renumbered by (label, number), so that places say nothing of edges."""
        order = sorted(range(self.m), key=lambda v: (self.labels[v], v))
        to = {v: i for i, v in enumerate(order)}
        return QueryGraph.of([self.labels[v] for v in order], [(to[i], to[j]) for i, j in self.edges])

    def heights(self) -> list[int]:
        """Of each vertex: the greatest distance to another, by breadth-first search."""
        nb, out = slots.neighbours(self.m, self.mask), []
        for v in range(self.m):
            seen, layer, height = {v}, {v}, 0
            while len(seen) < self.m:
                layer = set().union(*(nb[x] for x in layer)) - seen
                seen |= layer
                height += 1
            out.append(height)
        return out


@dataclass(frozen=True)
class Root:
    label: int
    height: int
    vertex: int


def choose_root(q: QueryGraph, histogram: Mapping[int, int], pad_height: bool = True) -> Root:
    """Least height of 2 or more, then the label rarer in the graph, then the smaller number.
    Where all heights are 1 (an edge, complete graphs) the height is padded to 2: a larger
    ball is always sound, and a height of 1 would tell that the root touches every vertex."""
    high = q.heights()
    able = [v for v in range(q.m) if high[v] >= 2]
    if not able:
        v = min(range(q.m), key=lambda v: (histogram.get(q.labels[v], 0), v))
        return Root(q.labels[v], 2 if pad_height else high[v], v)
    v = min(able, key=lambda v: (high[v], histogram.get(q.labels[v], 0), v))
    return Root(q.labels[v], high[v], v)


def encode(q: QueryGraph, prime: int, scheme: str) -> list[int]:
    """Cells of slot pairs i < j. Scheme A: an edge is 1, a non-edge the prime; B: swapped."""
    mark = {"A": (prime, 1), "B": (1, prime)}[scheme]
    return [mark[q.mask >> p & 1] for p in range(q.m * (q.m - 1) // 2)]


def package(q: QueryGraph, key: ClientKey, root: Root, scheme: str | None = None, c: int | None = None, pack: int | None = None, qid: str = "q") -> EncryptedQuery:
    """What the server gets. The scheme follows from the query's size and c unless given; a
    size or a packing beyond the bounds is an error, as verdicts could then be wrong."""
    limit = bounds.max_query_b(key.bits_p, key.bits_q, key.bits_r)
    scheme = scheme or bounds.choose_scheme(q.m, limit if c is None else min(c, limit))
    if scheme == "A":
        most = bounds.max_factors_a(key.bits_p, key.bits_q, key.bits_r, q.m)
        pack = pack or min(10, most)
        if not 1 <= pack <= most:
            raise ValueError(f"at most {most} mappings a message at these lengths")
    else:
        pack = pack or 100
        if q.m > bounds.max_query_b(key.bits_p, key.bits_q, key.bits_r, pack):
            raise ValueError(f"a query of {q.m} vertices is too large for sums of {pack} products")
    s = q.in_slots()
    cells = tuple(encrypt(key, x) for x in encode(s, key.q, scheme))
    filler = encrypt(key, key.q if scheme == "A" else 1)
    return EncryptedQuery(qid, s.labels, root.label, root.height, cells, filler, scheme, pack, key.p)


def query_table(spark: SparkSession, named: Mapping[str, QueryGraph]) -> DataFrame:
    """(qid, labels, edge_mask), vertices in their own order."""
    return spark.createDataFrame([(k, list(q.labels), q.mask) for k, q in named.items()], "qid string, labels array<int>, edge_mask long")
