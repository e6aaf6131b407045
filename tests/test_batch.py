"""Dominance on generated balls, numbering of messages, early stops, long paths."""

import random

import pytest
from pyspark.sql import functions as F

from blindgraph.client import query as cq
from blindgraph.client import reader
from blindgraph.client.cipher import keygen
from blindgraph.operators import dominance, verify
from blindgraph.operators.candidates import Balls
from blindgraph.operators.graph import from_edges
from blindgraph.operators.package import EncryptedQuery
from blindgraph.plans import engine, exact, workloads
from blindgraph.sources import views


@pytest.fixture(scope="module")
def balls(spark):
    """Random balls with hubs, leaves and cliques: ball number to (labels, neighbours)."""
    dice, held = random.Random(6), {}
    for s in range(30):
        n = dice.randrange(3, 14)
        label = {v: dice.randrange(2) for v in range(n)}
        near = {v: set() for v in range(n)}
        for v in range(1, n):
            for w in {dice.randrange(v), *([0] if dice.random() < 0.7 else []), *(x for x in range(v) if dice.random() < 0.15)}:
                near[v].add(w)
                near[w].add(v)
        held[s] = label, near
    vertices = [(s, v, label[v], 0) for s, (label, _) in held.items() for v in label]
    edges = [(s, v, w, label[v], label[w]) for s, (label, near) in held.items() for v in near for w in near[v]]
    cs = Balls(spark.createDataFrame(vertices, "s long, v long, label int, hop int"), spark.createDataFrame(edges, "s long, a long, b long, a_label int, b_label int"))
    return held, cs.materialized()


def test_dominance_against_sets(balls):
    held, cs = balls
    want = set()
    for s, (label, near) in held.items():
        for low in near:
            for high in near:
                if low != high and label[low] == label[high] and near[low] - {high} <= near[high] - {low}:
                    if (len(near[low]), low) < (len(near[high]), high):
                        want.add((s, low, high, "clique" if high in near[low] else "indep"))
    assert {tuple(r) for r in dominance.pairs(cs).collect()} == want and len(want) > 50
    counted = {(r["s"], r["v"]): r["n"] for r in dominance.dominators(cs).collect()}
    assert counted == {(s, v): sum(p[:2] == (s, v) for p in want) for s, (_, near) in held.items() for v in near}


def test_chains_against_a_plain_fold(balls):
    held, cs = balls
    got = {(r["s"], r["v"]): (r["chain"], r["rank"]) for r in dominance.chains(cs).collect()}
    for s, (label, near) in held.items():
        made = {}
        for v in sorted(near, key=lambda v: (label[v], len(near[v]), v)):
            for number, chain in enumerate(made.setdefault(label[v], [])):
                top, touch = chain[-1], chain[-1] in near[v]
                if near[top] - {v} <= near[v] - {top} and all((chain[k] in near[chain[k + 1]]) == touch for k in range(len(chain) - 1)):
                    chain.append(v)
                    break
            else:
                number = len(made[label[v]])
                made[label[v]].append([v])
            assert got[s, v] == (number, made[label[v]][number].index(v) + 1)


@pytest.mark.parametrize(("scheme", "pack"), [("A", 10), ("B", 100), ("B", 7)])
def test_messages_do_not_depend_on_partitions(spark, scheme, pack):
    key = keygen(1024, 32, 32, 3)
    eq = cq.package(cq.QueryGraph.of((0, 0, 0, 1), [(0, 1), (1, 2), (2, 3)]), key, cq.Root(1, 2, 0), scheme, pack=pack)
    masks = [(code, k, (code * 7 + k) % 64) for code in range(40) for k in range(6)]
    df = spark.createDataFrame(masks, "code long, perm_id int, mapped_mask long")
    before, sent = spark.conf.get("spark.sql.shuffle.partitions"), []
    try:
        for n in (1, 4, 64):
            spark.conf.set("spark.sql.shuffle.partitions", str(n))
            sent.append(sorted((r["msg_id"], bytes(r["value"]), r["packed"]) for r in verify.verify(df.repartition(n), eq).collect()))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert sent[0] == sent[1] == sent[2] and len(sent[0]) == -(-len(masks) // pack)


def test_stops(spark):
    """Triangles far apart, in which one holds the pattern's pendant vertex."""
    edges = []
    for k in range(20):
        edges += [(10 * k, 10 * k + 1), (10 * k + 1, 10 * k + 2), (10 * k, 10 * k + 2)]
    g = from_edges(spark.createDataFrame([*edges, (50, 53)], "a long, b long"), "attribute", spark.createDataFrame([(10 * k + i, i) for k in range(20) for i in range(4)], "id long, label int")).materialized()
    key = keygen(1024, 32, 32, 4)
    eq = cq.package(cq.QueryGraph.of((0, 1, 2, 3), [(0, 1), (1, 2), (0, 2), (0, 3)]), key, cq.Root(0, 2, 0), "B")
    at = {r["s"]: r["n"] for r in spark.createDataFrame([(10 * k,) for k in range(20)], "s long").select("s", F.pmod(F.xxhash64("s"), F.lit(2)).alias("n")).collect()}[50]
    for stop, batches in (("first_hit", at + 1), (1, min(2, at + 2))):
        r = engine.run(g, eq, read=lambda m: reader.verdict(m, key), stop=stop, batches=2)
        assert r.hit and r.batches == batches


def test_long_paths(spark):
    ids = list(range(1000))
    random.Random(7).shuffle(ids)
    g = from_edges(spark.createDataFrame(list(zip(ids, ids[1:], strict=False)), "a long, b long"))
    assert {r["component"] for r in g.components().collect()} == {0}


def test_all_turns_count(spark, tmp_path):
    rows = [(c, t, "user", "x") for c, n in ((1, 20), (2, 3)) for t in range(n)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    assert views.turns(spark, str(tmp_path)).count() == 19 + 2


def test_batch_matching_and_refinement(spark):
    dice = random.Random(8)
    edges = [(a, b) for a in range(24) for b in range(a) if dice.random() < 0.2]
    g = from_edges(spark.createDataFrame(edges, "a long, b long"), "attribute", spark.createDataFrame([(v, v % 3) for v in range(24)], "id long, label int")).materialized()
    queries = {"path": cq.QueryGraph.of((0, 1, 2), [(0, 1), (1, 2)]), "triangle": cq.QueryGraph.of((0, 1, 2), [(0, 1), (1, 2), (0, 2)]), "square": cq.QueryGraph.of((0, 1, 0, 1), [(0, 1), (1, 2), (2, 3), (0, 3)])}
    want = {k: exact.join_plan(g, q).count() for k, q in queries.items()}
    for held in (None, exact.refine_batch(g, queries)):
        got = {r["qid"]: r["n"] for r in exact.match_batch(g, queries, held).groupBy("qid").agg(F.count("*").alias("n")).collect()}
        assert got == {k: n for k, n in want.items() if n}
    assert workloads.one_edge_more(queries["triangle"]) is None and workloads.one_edge_more(queries["path"]).edges == queries["triangle"].edges


def test_package_alone_is_enough():
    assert "edges" not in EncryptedQuery.__dataclass_fields__
