"""Bundles of queries against the stages one after another."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from blindgraph.client import query as cq
from blindgraph.operators import batch, bundles, graph
from blindgraph.operators.batch import Asked
from blindgraph.operators.bundles import Bundles
from blindgraph.operators.graph import from_edges
from blindgraph.plans import grid

LABELS = 3


@pytest.fixture(scope="module")
def given(spark):
    dice = random.Random(12)
    edges = [(a, b) for a in range(60) for b in range(a) if dice.random() < (0.5 if b == 0 else 0.06)]
    g = from_edges(spark.createDataFrame(edges, "a long, b long"), "attribute", spark.createDataFrame([(v, v % LABELS) for v in range(60)], "id long, label int"), held=True)
    path, star = ((2, 0, 0, 2), [(0, 1), (1, 2), (2, 3)]), ((1, 0, 0, 0), [(0, 1), (0, 2), (0, 3)])
    queries = {"edge": cq.QueryGraph.of((0, 1), [(0, 1)]), "again": cq.QueryGraph.of((1, 0), [(0, 1)]), "triangle": cq.QueryGraph.of((0, 1, 2), [(0, 1), (1, 2), (0, 2)])}
    queries |= {"path": cq.QueryGraph.of(*path), "star": cq.QueryGraph.of(*star), "rare": cq.QueryGraph.of((1, 1, 1, 1, 0), [(0, 1), (1, 2), (2, 3), (3, 4)])}
    asked = Asked.of(spark, grid.opaque(queries, {r["label"]: r["n"] for r in g.label_histogram().collect()}))
    cs = batch.balls(g, asked)
    return g, asked, cs, batch.prune(g, cs, asked)


def _sets(df):
    return {(r["qid"], r["s"], tuple(m["v"] for m in r["members"]), r["edge_mask"], r["weight"]) for r in df.collect()}


@pytest.mark.parametrize(("bits", "hub", "bounds"), [(62, 65_536, {}), (1, 65_536, {}), (2, 2, {}), (62, 2, {"vertices": 20}), (2, 65_536, {"entries": 60}), (62, 65_536, {"vertices": 0})])
@pytest.mark.parametrize("limit", [2_000, 10**9])
def test_bundles_against_stages(spark, given, monkeypatch, bits, hub, bounds, limit):
    """Sizes, balls to ship and sets, however queries are bundled, also beyond the bounds."""
    monkeypatch.setattr(batch, "HUB", hub)
    g, asked, cs, rows = given
    made = Bundles.of(asked, bits)
    found = bundles.find(g, asked, made, limit, **bounds)
    named = spark.createDataFrame(list(made.named), "qid string, class int")
    here, large = batch.split(rows, asked, limit)
    count = [{(r["qid"], r["s"]): r["n"] for r in t.groupBy("qid", "s").agg(F.count("*").alias("n")).collect()} for t in (cs.vertices, rows)]
    over = {(r["qid"], r["s"]) for r in large.collect()}
    got = {(r["qid"], r["s"]): (r["before"], r["after"], r["shipped"]) for r in found.sizes.join(named, "class").collect()}
    assert got == {k: (n, count[1][k], k in over) for k, n in count[0].items()} and bool(over) == (limit == 2_000)
    assert _sets(found.sets.join(named, "class")) == _sets(batch.enumerate_sets(here, asked))


def test_same_queries_are_one_class(given):
    made = Bundles.of(given[1], 2)
    of = dict(made.named)
    assert of["edge"] == of["again"] and len(made.classes) == 5 and sorted(itertools.chain(*made.bundles)) == list(range(5))
    assert all(len(ks) <= 2 and len({made.classes[k][1] for k in ks}) == 1 for ks in made.bundles)


def test_pairs_are_made_once(spark):
    seen = spark.sparkContext.accumulator(0)

    def counted(parts):
        for t in parts:
            seen.add(len(t))
            yield t

    pairs = spark.createDataFrame([(1, 2), (2, 3), (2, 1), (3, 3)], "a long, b long").mapInPandas(counted, "a long, b long")
    g = from_edges(pairs, held=True)
    assert {tuple(r) for r in g.edges.collect()} == {(1, 2, 1, 2), (2, 1, 2, 1), (2, 3, 2, 1), (3, 2, 1, 2)} and seen.value == 4


def test_balls_to_ship_are_answered(spark, given):
    """Verdicts of queries with balls over the limit, by all methods, also beyond the bounds."""
    g, asked, _, _ = given
    edges, labels = [tuple(r) for r in g.edges.select("src", "dst").collect()], {r["id"]: r["label"] for r in g.vertices.collect()}
    near = {v: {b for a, b in edges if a == v} for v in labels}
    queries = {"bfs3-1": cq.QueryGraph.of((0, 1, 2), [(0, 1), (1, 2), (0, 2)]), "bfs4-1": cq.QueryGraph.of((2, 0, 0, 2), [(0, 1), (1, 2), (2, 3)])}
    queries |= {k.replace("-", "+-"): grid.workloads.one_edge_more(q) for k, q in queries.items() if k != "bfs3-1"}
    queries["dfs4-1"] = cq.QueryGraph.of((0, 0, 0, 0), [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)])
    packages = grid.opaque(queries, {r["label"]: r["n"] for r in g.label_histogram().collect()})
    want = {qid: any(all(labels[v] == x for v, x in zip(t, q.labels, strict=True)) and all(t[j] in near[t[i]] for i, j in q.edges) for t in itertools.permutations(labels, q.m) if labels[t[0]] == q.labels[0] and t[1] in near[t[0]]) for qid, q in queries.items() if q.m == 3}
    seen = []
    for limit in (10**9, 0):
        st = grid.Staged(g, queries, packages, Asked.of(spark, packages), limit, ship=True)
        assert st.shipped.isEmpty() == (limit == 10**9)
        rows = {(r["kind"], r["n"], r["method"]): (r["queries"], r["found"]) for r in grid.verdicts(st).collect()}
        for kind, n, _ in rows:
            assert len({rows[kind, n, m] for m in ("join", "refine", "A", "B")}) == 1
        seen.append(rows)
    assert seen[0] == seen[1] and sum(n for (_, _, m), (n, _) in seen[0].items() if m == "A") == len(queries)
    assert seen[0]["bfs", 3, "A"] == (1, int(want["bfs3-1"])) and {found for _, found in seen[0].values()} == {0, 1}
    sent = [sorted((r["class"], r["s"], r["v"], r["label"], sorted(r["near"])) for r in bundles.find(g, st.asked, st.made, 50, vertices=n, ship=True).sent.collect()) for n in (0, 100)]
    assert sent[0] == sent[1] and sent[0]


def test_anchors_in_parts(spark, given):
    """The same balls and sets however few anchors run at once, and no list is left behind."""
    g, asked, _, _ = given
    made = Bundles.of(asked)
    seen = []
    for anchors in (10**6, 25):
        found = bundles.find(g, asked, made, 2_000, anchors=anchors)
        seen.append([sorted(map(str, t.collect())) for t in (found.sizes, found.sets)])
    assert seen[0] == seen[1] and all(seen[0])
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("beside_")]


def test_pairs_go_once_both_parts_stand(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(graph, "shared_folder", lambda _: str(tmp_path))
    g = from_edges(spark.createDataFrame([(1, 2), (2, 3)], "a long, b long"), held=True)
    assert len(list(tmp_path.iterdir())) == 2 and g.edges.count() == 4 and g.vertices.count() == 3


def test_the_sweep_needs_its_own_queries_only(spark):
    """Rows of the largest depth-first queries alone are those out of the whole workload."""
    grid.forget()
    few = grid.staged(spark, "/root/testdata/sf0.001", "users", sizes=(8,), kinds=("dfs",))
    whole = grid.staged(spark, "/root/testdata/sf0.001", "users")
    assert few.queries == {k: q for k, q in whole.queries.items() if k.startswith("dfs8")} and few.queries
    assert len(few.made.classes) < len(whole.made.classes)
    assert sorted(grid.pack_sweep(few).collect()) == sorted(grid.pack_sweep(whole).collect())
