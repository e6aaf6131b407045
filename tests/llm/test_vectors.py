"""Nearest neighbours and embedding near-duplicates against brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from blindgraph.llm import onebit, pivots

SCHEMA = "vec_id long, embedding array<float>, label int, vec string, id int"


def _cos(a, b):
    a, b = np.asarray(a, float), np.asarray(b, float)
    return float(a @ b / np.sqrt((a @ a) * (b @ b)))


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(3)
    vs = {i: rng.standard_normal(16).astype(np.float32).tolist() for i in range(150)}
    for k in range(30):  # a chain of near copies, close to the limit
        base = np.array(vs[k % 5])
        vs[200 + k] = (base + rng.standard_normal(16) * 0.12 * (1 + k % 4)).astype(np.float32).tolist()
    for k in range(40):  # exact copies, and copies of another length
        vs[300 + k] = [2 * x for x in vs[0]] if k % 2 else vs[0]
    vs |= {400: None, 401: [0.0] * 16, 402: [float("nan")] + [1.0] * 15, 403: [None] + [1.0] * 15, 404: [float("inf")] + [1.0] * 15, 405: [1.0, 2.0], 406: [], 450: None}
    return vs


@pytest.fixture(scope="module")
def table(spark, rows):
    data = [(i, v, 1, "x", 7) for i, v in rows.items()] + [(3, rows[3], 2, "again", 8), (None, rows[1], 0, "", 0)]
    return spark.createDataFrame(data, SCHEMA).repartition(3)


def _sound(v):
    return v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v) and any(v)


def test_search(table, rows):
    sound = {i: v for i, v in rows.items() if _sound(v)}
    got = {}
    for r in onebit.search(table, F.col("id") % 50 == 0, 5).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    asked = [i for i in sound if i % 50 == 0]
    assert set(got) == set(asked)
    hits = total = 0
    for i in asked:
        near = sorted(((-_cos(sound[i], v), j) for j, v in sound.items() if j != i and len(v) == len(sound[i])))[:5]
        mine = sorted(got[i])
        assert [r for r, _, _ in mine] == list(range(1, len(near) + 1))
        assert all(abs(s - _cos(sound[i], sound[j])) < 1e-12 for _, j, s in mine)
        hits += sum(abs(s + near[k][0]) < 1e-9 for k, (_, _, s) in enumerate(mine))
        total += len(near)
    assert hits >= 0.99 * total


def test_bound_holds_for_nearly_all():
    rng = np.random.default_rng(1)
    for dim in (64, 100, 300):
        x, q = rng.standard_normal((2000, dim)), rng.standard_normal((20, dim))
        turns = onebit.rotations(dim, 7)
        codes, scale = onebit.encode(x, turns)
        assert codes.shape == (2000, len(turns), -(-dim // 64))
        i, j = (a.ravel() for a in np.mgrid[:20, :2000])
        true = (pivots.unit_rows(q) @ pivots.unit_rows(x).T)[i, j]
        asked = onebit.Asked(q, turns)
        est, bound = onebit.estimate(codes, scale, asked, i, j, 2.5)
        assert (np.abs(est - true) <= bound).mean() > 0.97 and np.abs((est - true).mean()) < 0.01
        # the bit counts are the product with the sign vectors, but for the cutting of the query
        signs = np.where(pivots.unit_rows(x) @ turns[0] > 0, 1, -1) / np.sqrt(dim)
        product = asked.products(0, np.arange(20)[:, None], codes[None, :, 0])
        assert np.abs(product - pivots.unit_rows(q) @ turns[0] @ signs.T).max() < 6 * asked.step[0].max() / np.sqrt(12)


def test_few_vectors_are_reranked(spark):
    """Under a tenth of all query-vector pairs are met exactly, and nothing is lost."""
    docs = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = docs.select("vec_id", "embedding").toPandas()
    x = pivots.unit_rows(np.stack(rows["embedding"]).astype(float))
    ids = rows["vec_id"].to_numpy()
    got = onebit.search(docs, F.col("id") % 50 == 0, 5).toPandas()
    at = {v: k for k, v in enumerate(ids)}
    asked = np.unique(got["query_id"])
    assert len(asked) == (ids % 50 == 0).sum()
    sims = x[[at[i] for i in asked]] @ x.T
    sims[np.arange(len(asked)), [at[i] for i in asked]] = -2
    want = -np.sort(-sims, axis=1)[:, :5]
    mine = got.sort_values(["query_id", "rank"])["score"].to_numpy().reshape(-1, 5)
    assert (np.abs(mine - want) < 1e-9).mean() >= 0.99
    assert got.groupby("query_id")["reranked"].first().mean() < 0.1 * len(ids)


def test_near_duplicates(table, rows):
    sound = {i: v for i, v in rows.items() if _sound(v)}
    links = {i: {j for j, w in sound.items() if j != i and len(w) == len(v) and _cos(v, w) >= 0.9} for i, v in sound.items()}
    root = {}
    for i in sorted(rows):
        if i not in root:
            todo = [i]
            root[i] = i
            while todo:
                for j in links.get(todo.pop(), ()):
                    if j not in root:
                        root[j] = i
                        todo.append(j)
    got = {r["vec_id"]: r for r in pivots.near_duplicates(table).collect()}
    assert set(got) == set(rows)
    for i in rows:
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (len(links.get(i, ())), root[i], root[i] == i), i


def test_long_lists_are_tiled(table, rows, monkeypatch):
    want = {tuple(r) for r in pivots.near_duplicates(table).collect()}
    monkeypatch.setattr(pivots, "TILE", 16)
    assert {tuple(r) for r in pivots.near_duplicates(table).collect()} == want


def test_recall_at_the_limit():
    rng = np.random.default_rng(2)
    points = pivots.unit_rows(rng.standard_normal((900, 64)))
    x = pivots.unit_rows(rng.standard_normal((1500, 64)))
    z = rng.standard_normal((1500, 64))
    z = pivots.unit_rows(z - (z * x).sum(axis=1, keepdims=True) * x)
    y = 0.9 * x + np.sqrt(1 - 0.81) * z
    a, b = pivots.prefixes(x, points, 12), pivots.prefixes(y, points, 12)
    assert ((a[:, :, None] == b[:, None, :]).any(axis=2).sum(axis=1) >= 2).mean() >= 0.99


def test_empty(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert onebit.search(none, F.col("id") % 50 == 0).count() == 0
    assert pivots.near_duplicates(none).count() == 0
