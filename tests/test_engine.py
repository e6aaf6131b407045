"""The private path on the running example, small fixtures and generated graphs."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from blindgraph.client import query as cq
from blindgraph.client import reader
from blindgraph.client.cipher import keygen
from blindgraph.operators import candidates, dominance, mappings, matchings, shapes
from blindgraph.operators.graph import from_edges
from blindgraph.operators.package import EncryptedQuery
from blindgraph.plans import engine, exact, privacy, workloads
from blindgraph.sources.views import VIEWS

LABEL = {0: 0, 1: 1, 2: 2, 3: 1, 4: 2, 5: 2, 6: 2}
EDGES = [(0, 1), (0, 2), (0, 3), (1, 2), (1, 4), (3, 5), (3, 6)]
TOY = cq.QueryGraph.of((0, 1, 2, 2), [(0, 1), (0, 2), (1, 2), (1, 3)])


def labelled(spark, edges, label):
    pairs = spark.createDataFrame(edges, "a long, b long")
    return from_edges(pairs, "attribute", spark.createDataFrame(list(label.items()), "id long, label int")).materialized()


@pytest.fixture(scope="module")
def toy(spark):
    return labelled(spark, EDGES, LABEL)


@pytest.fixture(scope="module")
def key():
    return keygen(1024, 32, 32, 11)


def ask(g, q, key, sw=engine.Switches(), root=None, **package):
    hist = {r["label"]: r["n"] for r in g.label_histogram().collect()}
    eq = cq.package(q, key, root or cq.choose_root(q, hist), **package)
    return engine.run(g, eq, sw, lambda m: reader.verdict(m, key), lambda v, e: reader.match_shipped(v, e, q))


def brute(edges, label, q):
    near = {frozenset(e) for e in edges}
    return any(
        all(label[v] == q.labels[i] for i, v in enumerate(vs)) and all(frozenset((vs[i], vs[j])) in near for i, j in q.edges)
        for vs in itertools.permutations(label, q.m)
    )


def test_running_example_stages(spark, toy, key):
    eq = cq.package(TOY, key, cq.Root(0, 2, 0))
    r = engine.stages(toy, eq, engine.Switches(), order="degree")
    assert r.balls.vertices.count() == 7 == r.pruned.vertices.count()
    sets = {tuple(sorted(m["v"] for m in row["members"])) for row in r.sets.collect()}
    assert sets == {(0, 1, 2, 4), (0, 2, 3, 5), (0, 2, 3, 6), (0, 3, 5, 6)}
    assert r.shapes.count() == 3 and r.mapped.count() == 5
    perms = shapes.permutation_table(spark, eq.labels)
    assert perms.count() == 2
    sub = shapes.cache(shapes.perm_code(r.sets, perms), perms, "sub", 5, 4, "sequential")
    assert 1 <= sub.count() <= 2
    valid = r.mapped.where(mappings.violations(TOY.in_slots().mask) == 0)
    assert valid.count() == 1


def test_running_example_answer(toy, key):
    r = ask(toy, TOY, key, scheme="A", pack=4)
    assert r.hit and r.counts["mappings"] == 5 and r.counts["messages"] >= 2


def test_shipping_and_absent_labels(toy, key):
    assert ask(toy, TOY, key, engine.Switches(limit=0)).hit  # every ball goes to the client
    absent = cq.QueryGraph.of((0, 9), [(0, 1)])
    r = ask(toy, absent, key)
    assert r.hit is False and r.counts["messages"] == 0


@pytest.mark.parametrize("seed", range(2))
def test_answers_do_not_depend_on_switches(spark, key, seed):
    rng = random.Random(seed)
    label = {v: rng.randrange(2) for v in range(9)}
    edges = [e for e in itertools.combinations(range(9), 2) if rng.random() < 0.3]
    label = {v: x for v, x in label.items() if any(v in e for e in edges)}
    q = cq.QueryGraph.of([rng.randrange(2) for _ in range(4)], [(0, 1), (1, 2), (2, 3)] + ([(0, 2)] if seed else []))
    g = labelled(spark, edges, label)
    want = brute(edges, label, q)
    assert exact.join_plan(g, q).limit(1).count() == want
    ways = [engine.Switches("strip", "chains", "sub", 5, "maximal"), engine.Switches(dominance=None, cache="off", use_twins=False)]
    for k, sw in enumerate(ways):
        assert ask(g, q, key, sw, scheme="AB"[k % 2]).hit == want


def test_stages_see_labels_only(toy, key):
    """Two queries with the same labels, root and height give the same counts at each stage."""
    other = cq.QueryGraph.of((0, 1, 2, 2), [(0, 1), (0, 2), (1, 3)])
    counts = []
    for q in (TOY, other):
        r = engine.stages(toy, cq.package(q, key, cq.Root(0, 2, 0)))
        counts.append([x.count() for x in (r.balls.vertices, r.balls.edges, r.pruned.vertices, r.sets, r.shapes, r.mapped)])
    assert counts[0] == counts[1]


def _pairs(spark, edges, label, ls):
    eq = EncryptedQuery("q", (0, 1), ls, 2, (), 0, "B", 1, 2)
    cs = candidates.balls(labelled(spark, edges, label), eq).materialized()
    return eq, cs, {tuple(r) for r in dominance.pairs(cs).select("low", "high", "kind").collect()}


def test_dominance_of_leaves_and_cliques(spark):
    # leaves of a star are twins; in a clique neighbourhoods are contained when closed
    star = [(0, 1), (0, 2), (0, 3), (3, 4), (2, 4)]
    eq, cs, pairs = _pairs(spark, star, {0: 0, 1: 1, 2: 1, 3: 1, 4: 0}, 0)
    assert {(1, 2, "indep"), (1, 3, "indep"), (2, 3, "indep")} <= pairs
    kept = {r["v"] for r in dominance.prune(cs, eq).vertices.where("s = 0").collect()}
    chain = {r["v"] for r in dominance.prune(cs, eq, "chains").vertices.where("s = 0").collect()}
    assert kept <= chain and 3 in kept and 1 not in kept and 0 in kept
    clique = [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3), (3, 4)]
    _, _, pairs = _pairs(spark, clique, {0: 0, 1: 1, 2: 1, 3: 1, 4: 0}, 0)
    assert {(1, 2, "clique"), (1, 3, "clique"), (2, 3, "clique")} <= pairs


def test_twins_divide_mappings(spark):
    """Five vertices of one label round a centre: 120 bijections, one without twins."""
    labels = (0, 1, 1, 1, 1, 1)
    mask = sum(1 << k for k in range(5))
    perms = shapes.permutation_table(spark, labels)
    codes = spark.createDataFrame([(mask,)], "code long")
    assert mappings.enumerate_mappings(codes, perms, labels, False).count() == 120
    assert mappings.enumerate_mappings(codes, perms, labels, True).count() == 1


def test_privacy_counts(spark):
    for m, n in ((2, 0), (3, 3), (4, 37)):
        assert privacy.count_P(spark, tuple(range(m)), 0, 2).first()[0] <= n
        anywhere = privacy.structures(spark, tuple(range(m)))
        least = F.array_min(F.filter(F.array(*[f"h{i}" for i in range(m)]), lambda x: x >= 2))
        assert anywhere.where(least == 2).count() == n


def test_view_sizes(spark):
    d = "/root/testdata/sf0.001"
    for view, size in {"copart": (180, 308), "codoc": (88, 478), "users": (15, 92), "knn": (500, 985), "turns": (87, 67)}.items():
        s = from_edges(VIEWS[view](spark, d)).stats().first()
        assert (s["vertices"], s["edges"]) == size, view


def test_grown_queries_are_true(spark):
    g = from_edges(VIEWS["copart"](spark, "/root/testdata/sf0.001")).materialized()
    for kind in ("bfs", "dfs"):
        for q in workloads.grow(g, kind, 4, 2).values():
            assert exact.join_plan(g, q).limit(1).count() == 1


def test_matching_enumeration_against_brute_force(spark):
    rng = random.Random(5)
    label = {v: v % 3 for v in range(10)}
    edges = [e for e in itertools.combinations(range(10), 2) if rng.random() < 0.35]
    eq = EncryptedQuery("q", (0, 1, 1, 2), 0, 2, (), 0, "B", 1, 2)
    cs = candidates.balls(labelled(spark, edges, label), eq).materialized()
    got = {tuple(sorted(m["v"] for m in r["members"])): r["edge_mask"] for r in matchings.enumerate_sets(cs, eq).collect()}
    near = {frozenset(e) for e in edges}
    ball = {}
    for r in cs.vertices.collect():
        ball.setdefault(r["s"], set()).add(r["v"])
    want = set()
    for s, vs in ball.items():
        for c in itertools.combinations(sorted(vs), 4):
            if s in c and sorted(label[v] for v in c) == [0, 1, 1, 2]:
                seen, todo = {c[0]}, [c[0]]
                while todo:
                    u = todo.pop()
                    for v in c:
                        if v not in seen and frozenset((u, v)) in near:
                            seen.add(v)
                            todo.append(v)
                if len(seen) == 4:
                    want.add(c)
    assert set(got) == want
    for c, mask in got.items():
        assert mask.bit_count() == sum(frozenset(p) in near for p in itertools.combinations(c, 2))
