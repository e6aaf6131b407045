"""Verified near copies against plain code over all pairs."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from blindgraph.llm import near_copies
from blindgraph.llm.shared import spread_labels
from blindgraph.llm.simhash import fingerprint

SCHEMA = "doc_id long, text string, fp string, node int, label int"


def shingles(text, words=5):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[k : k + words]) for k in range(len(w) - words + 1)) or frozenset([tuple(w)] if w else [])


def brute(rows, least=0.8, words=5, radius=12):
    rows = [(i, shingles(t, words), fingerprint((t or "").encode(), words)) for i, t in rows if i is not None]
    root = {i: i for i, _, _ in rows}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for (i, a, x), (j, b, y) in itertools.combinations(rows, 2):
        shared = len(a & b)
        linked = a and b and shared >= least * (len(a) + len(b) - shared) and (x ^ y).bit_count() <= radius
        if a == b or linked:
            low, high = sorted((top(i), top(j)))
            root[high] = low
    return {i: top(i) for i in root}


@pytest.fixture(scope="module")
def rows():
    """Random texts, long chains of copies that drift apart, and odd rows."""
    dice = random.Random(3)
    out = [(None, "no id"), (1, None), (2, ""), (3, " \n"), (4, "one two"), (5, "ONE  two"), (6, "one three"), (7, "a b c d e " * 500), (7, "other text of the same id")]
    ident = 100
    for _ in range(6):
        text = [f"w{dice.randrange(400)}" for _ in range(dice.randrange(60, 300))]
        for _ in range(25):
            out.append((ident, " ".join(text)))
            ident += 1
            text = list(text)
            for _ in range(dice.randrange(0, 5)):
                text[dice.randrange(len(text))] = f"w{dice.randrange(400)}"
    out += [(i, " ".join(f"w{dice.randrange(400)}" for _ in range(40))) for i in range(400, 460)]
    dice.shuffle(out)
    return out


@pytest.mark.parametrize("tile", [near_copies.TILE, 7])
def test_components(spark, rows, tile, monkeypatch):
    monkeypatch.setattr(near_copies, "TILE", tile)
    df = spark.createDataFrame([(i, t, "x", 0, 0) for i, t in rows], SCHEMA).repartition(4)
    got = near_copies.near_duplicates(df).collect()
    want = brute(rows)
    assert len(got) == len(want) and {r["doc_id"]: r["component_id"] for r in got} == want
    assert 20 < len(set(want.values())) < len(want)


def test_empty(spark):
    assert near_copies.near_duplicates(spark.createDataFrame([], SCHEMA)).collect() == []


def test_near_copies_that_fingerprints_of_three_bits_miss(spark):
    """The share of pairs at 0.8 or more that are found, over the whole table."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_duplicates(docs).collect()}
    sets = {i: shingles(t) for i, t in rows}
    sized = sorted(sets, key=lambda i: len(sets[i]))
    true = [(i, j) for i, j in itertools.combinations(sized, 2) if len(sets[i]) >= 0.8 * len(sets[j]) and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    assert len(true) > 50
    assert sum(got[i] == got[j] for i, j in true) >= 0.97 * len(true)


def test_no_similar_pair_is_left_out(spark, rows):
    """The components are those of the similarity alone."""
    df = spark.createDataFrame([(i, t, "x", 0, 0) for i, t in rows], SCHEMA).repartition(4)
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_duplicates(df, radius=72, bits=256).collect()}
    assert got == brute(rows, radius=64) != brute(rows)


def test_the_pipeline_takes_every_similar_pair(spark, rows):
    import corpus_pipeline

    df = spark.createDataFrame([(i, t, "x", 0, 0) for i, t in rows if i not in (None, 7)], SCHEMA)
    kept = {r["doc_id"] for r in corpus_pipeline.near_duplicates(spark, df, "").collect()}
    assert kept == {top for i, top in brute(rows, radius=64).items() if i not in (None, 7)}


def test_equal_sets_with_other_repeats_are_copies(spark):
    """One line twice or fifty times after a passage: the fingerprints with repeats are far apart."""
    dice = random.Random(8)
    head, line = (" ".join(f"w{dice.randrange(10_000)}" for _ in range(n)) for n in (60, 9))
    texts = [(1, f"{head} {line} {line}"), (2, f"{head}{f' {line}' * 50}"), (3, line)]
    a, b = (fingerprint(t.encode(), 5) for _, t in texts[:2])
    assert shingles(texts[0][1]) == shingles(texts[1][1]) and (a ^ b).bit_count() > 12
    for more in ({}, {"radius": 72, "bits": 256}):
        got = near_copies.near_duplicates(spark.createDataFrame(texts, "doc_id long, text string"), **more).collect()
        assert {r["doc_id"]: r["component_id"] for r in got} == {1: 1, 2: 1, 3: 3}


def test_labels_stay_whole_over_many_calls():
    """Pairs given one at a time make the classes that they make at once."""
    dice = random.Random(2)
    for _ in range(300):
        n = dice.randrange(2, 12)
        pairs = [(dice.randrange(n), dice.randrange(n)) for _ in range(dice.randrange(1, 14))]
        label = np.arange(n)
        for i, j in pairs:
            spread_labels(label, np.array([i]), np.array([j]))
        want = list(range(n))
        for _ in range(n):
            for i, j in pairs:
                want[i] = want[j] = min(want[i], want[j])
        once = np.arange(n)
        spread_labels(once, *np.array(pairs).T)
        assert label.tolist() == once.tolist() == want


@pytest.mark.parametrize(("tile", "piece"), [(7, 2_000), (16_384, 400), (40, 9_000)])
def test_cut_components(spark, rows, tile, piece, monkeypatch):
    """Cells beyond a tile and components beyond a piece lose no link."""
    monkeypatch.setattr(near_copies, "TILE", tile)
    monkeypatch.setattr(near_copies, "PIECE", piece)
    monkeypatch.setattr(near_copies, "ENVOYS", 2)
    df = spark.createDataFrame([(i, t, "x", 0, 0) for i, t in rows], SCHEMA).repartition(4)
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_duplicates(df, radius=72, bits=256).collect()}
    assert got == brute(rows, radius=64)


def test_nothing_grows_with_the_square_of_a_group(spark):
    """Near copies of one text, most of them too far from each other to link: rows that any
    step makes stay within a few times the rows given."""
    dice = random.Random(4)
    text = [f"w{dice.randrange(10_000)}" for _ in range(120)]
    docs = []
    for i in range(600):
        new = list(text)
        for _ in range(dice.randrange(0, 16)):
            new[dice.randrange(len(new))] = f"x{dice.randrange(100_000)}"
        docs.append((i, " ".join(new)))
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_duplicates(df, radius=72, bits=256).collect()}
    assert got == brute(docs, radius=64)
    profile = near_copies.profiles(df, 5, bits=256).withColumnRenamed("doc_id", "node")
    assert near_copies.cell_links(profile, 72, 0.8).count() <= near_copies.CELLS * len(docs)


def test_fingerprints_find_the_candidates(spark):
    """Cells follow from the votes whose signs are the fingerprint, and sets of a similarity of
    just 0.8 share one; strangers rarely do."""
    dice = np.random.default_rng(5)
    low, high = [], []
    for n in (9, 45, 180) * 40:
        h = dice.integers(0, 2**63, 2 * n, dtype=np.int64).view(np.uint64)
        low.append(near_copies.wide_votes(h[:n], 256))
        high.append(near_copies.wide_votes(np.concatenate([h[n // 9 : n], h[n : n + n // 9]]), 256))  # 8 of 10 ninths in common
    x, y = near_copies.strongest(np.array(low)), near_copies.strongest(np.array(high))
    near, far = (x == y).any(axis=1).mean(), (x == np.roll(y, 1, axis=0)).mean()
    assert near > 0.98 and far < 0.001
    assert (near_copies.strongest(3 * np.array(low)) == x).all()  # strength is relative
    text = " ".join(f"w{i}" for i in range(30))
    row = near_copies.profiles(spark.createDataFrame([(1, text)], "doc_id long, text string"), 5, bits=256).first()
    cast = near_copies.wide_votes(near_copies._shingles(text.encode(), 5), 256)
    assert row["cells"] == near_copies.strongest(cast[None])[0].tolist()
    assert row["fp"] == near_copies.wide_fingerprints(cast[None]).view(np.int64)[0].tolist()


@pytest.mark.parametrize("tile", [near_copies.TILE, 7])
def test_pairs_that_share_no_cell_are_found(spark, rows, tile, monkeypatch):
    """With cells that tell all texts apart the prefixes alone find every similar pair."""
    monkeypatch.setattr(near_copies, "TILE", tile)
    profiles = near_copies.profiles
    monkeypatch.setattr(near_copies, "profiles", lambda *a, **more: profiles(*a, **more).withColumn("cells", F.expr("cast(array() as array<short>)")))
    df = spark.createDataFrame([(i, t, "x", 0, 0) for i, t in rows], SCHEMA).repartition(4)
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_duplicates(df, radius=72, bits=256).collect()}
    assert got == brute(rows, radius=64)


def test_prefixes_of_similar_sets_meet():
    dice = np.random.default_rng(9)
    for counts in (np.zeros(8, np.int64), dice.integers(0, 99, 1 << 10)):
        for n in range(1, 60):
            every = dice.integers(0, 2**63, 2 * n, dtype=np.int64).astype(np.uint64)
            for shared in range(1, n + 1):
                a, b = every[:n], every[n - shared : 2 * n - shared]
                if shared >= 0.8 * (2 * n - shared):
                    assert np.intersect1d(near_copies.prefix(a, counts, 0.8), near_copies.prefix(b, counts, 0.8)).size
