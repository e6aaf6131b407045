"""Balls one at a time: pruning against joins and plain sets, matching against all choices."""

import itertools
import random

import pytest

from blindgraph.client import query as cq
from blindgraph.operators import batch
from blindgraph.operators.batch import Asked
from blindgraph.operators.graph import from_edges
from blindgraph.plans import grid, workloads

LABELS = 3


@pytest.fixture(scope="module")
def given(spark):
    dice = random.Random(9)
    edges = [(a, b) for a in range(60) for b in range(a) if dice.random() < (0.5 if b == 0 else 0.06)]
    g = from_edges(spark.createDataFrame(edges, "a long, b long"), "attribute", spark.createDataFrame([(v, v % LABELS) for v in range(60)], "id long, label int")).materialized()
    queries = {
        "edge": cq.QueryGraph.of((0, 1), [(0, 1)]), "triangle": cq.QueryGraph.of((0, 1, 2), [(0, 1), (1, 2), (0, 2)]),
        "path": cq.QueryGraph.of((2, 0, 0, 2), [(0, 1), (1, 2), (2, 3)]), "star": cq.QueryGraph.of((1, 0, 0, 0), [(0, 1), (0, 2), (0, 3)]),
    }
    asked = Asked.of(spark, grid.opaque(queries, {r["label"]: r["n"] for r in g.label_histogram().collect()}))
    near: dict[int, set] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    return g, asked, batch.balls(g, asked), near


def _rows(df):
    return {(r["qid"], r["s"], r["v"]): set(r["near"]) for r in df.collect()}


def _by_ball(keys):
    out: dict[tuple, set] = {}
    for qid, s, v in keys:
        out.setdefault((qid, s), set()).add(v)
    return out


@pytest.mark.parametrize("hub", [65_536, 2])
def test_pruning_against_sets(given, monkeypatch, hub):
    """Whatever the rows a hub's neighbours stand in."""
    monkeypatch.setattr(batch, "HUB", hub)
    g, asked, cs, near = given
    need, want = batch.needed(asked), {}
    for (qid, s), ball in _by_ball((r["qid"], r["s"], r["v"]) for r in cs.vertices.collect()).items():
        inside = {v: near[v] & ball for v in ball}

        def above(v, inside=inside):
            return sum(w % LABELS == v % LABELS and inside[v] - {w} <= inside[w] - {v} and (len(inside[v]), v) < (len(inside[w]), w) for w in inside if w != v)

        kept = {v for v in ball if v == s or above(v) < need[qid][v % LABELS]}
        want |= {(qid, s, v): inside[v] & kept for v in kept}
    got = _rows(batch.prune(g, cs, asked))
    assert got == want and len(want) < cs.vertices.count()


@pytest.mark.parametrize(("vertices", "entries"), [(0, 10**6), (12, 10**6), (10**6, 60), (10**6, 1)])
def test_balls_over_the_bounds_are_pruned_too(given, vertices, entries):
    g, asked, cs, _ = given
    assert _rows(batch.prune(g, cs, asked, vertices, entries)) == _rows(batch.prune(g, cs, asked))


def test_sets_against_all_choices(given):
    g, asked, cs, _ = given
    rows = batch.prune(g, cs, asked)
    kept, need, want = _rows(rows), batch.needed(asked), {}
    for (qid, s), ball in sorted(_by_ball(kept).items()):
        parts = [list(itertools.combinations(sorted(v for v in ball if v % LABELS == x), n)) for x, n in sorted(need[qid].items())]
        for chosen in itertools.product(*parts):
            members = tuple(itertools.chain.from_iterable(chosen))
            seen, todo = {s}, [s]
            while todo:
                step = (kept[qid, s, todo.pop()] & set(members)) - seen
                seen |= step
                todo += step
            if s not in members or seen != set(members):
                continue
            mask = sum(1 << k for k, (a, b) in enumerate(itertools.combinations(members, 2)) if b in kept[qid, s, a])
            want.setdefault((qid, members), (s, mask, sum(len(kept[qid, s, v]) for v in members)))
    got = batch.enumerate_sets(rows, asked).collect()
    assert {(r["qid"], tuple(m["v"] for m in r["members"])): (r["s"], r["edge_mask"], r["weight"]) for r in got} == want
    assert len(got) == len(want) > 100 and all(m["label"] == m["v"] % LABELS for r in got for m in r["members"])


def test_kinds_grow_together(given):
    """Queries of both kinds in one pass are those of each kind by itself."""
    g = given[0]
    both = workloads.grow_sizes(g, ("bfs", "dfs"), (2, 4), 3)
    assert both == workloads.grow_sizes(g, ("bfs",), (2, 4), 3) | workloads.grow_sizes(g, ("dfs",), (2, 4), 3) and len(both) == 12
