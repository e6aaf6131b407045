"""Plain parts: masks, bounds, cipher, encoding, root choice, isolation of the server."""

import itertools
import pathlib
import random
import re

import pytest

from blindgraph.client import cipher
from blindgraph.client import query as cq
from blindgraph.functions import bounds, slots
from blindgraph.operators import shapes, verify
from blindgraph.operators.graph import from_edges
from blindgraph.plans import workloads

TOY = cq.QueryGraph.of((0, 1, 2, 2), [(0, 1), (0, 2), (1, 2), (1, 3)])


def test_masks_and_permutations():
    assert [slots.bit(4, i, j) for i, j in slots.pairs(4)] == list(range(6))
    assert slots.edges_of(5, slots.mask_of(5, [(0, 4), (2, 3)])) == [(0, 4), (2, 3)]
    for labels in ((0, 1, 2), (0, 0, 1), (3, 3, 3, 3), (1, 1, 2, 2, 2)):
        assert len(list(slots.permutations(labels))) == slots.permutation_count(labels)
    assert [sum(slots.connected(m, x) for x in range(1 << m * (m - 1) // 2)) for m in (2, 3, 4, 5)] == [1, 4, 38, 728]


def test_size_bounds():
    assert bounds.max_factors_a(2048, 32, 32) == 32
    assert bounds.max_factors_a(2048, 32, 32, 8) == 29
    assert bounds.max_query_b(2048, 32, 32) == 8 == bounds.max_query_b(2048, 32, 32, 100)
    assert bounds.choose_scheme(6, 6) == "B" and bounds.choose_scheme(7, 6) == "A"
    assert bounds.mapping_bound([1, 1, 1, 2], [1, 1, 2]) == 6
    fp, fn = bounds.error_bound("A", 1 << 32, 10)
    assert fp == pytest.approx(10 / 2**32) and fn == 0


def test_roots():
    assert cq.choose_root(TOY, {0: 1, 1: 2, 2: 4}) == cq.Root(0, 2, 0)
    edge = cq.QueryGraph.of((5, 6), [(0, 1)])
    assert cq.choose_root(edge, {5: 3, 6: 2}) == cq.Root(6, 2, 1)
    assert cq.choose_root(edge, {5: 3, 6: 2}, pad_height=False).height == 1
    for bad in (((1, 2, 3), [(0, 1)]), ((1,), []), ((1, 2), [(0, 0), (0, 1)])):
        with pytest.raises(ValueError):
            cq.QueryGraph.of(*bad)


def test_encodings_are_complements():
    a, b = (cq.encode(TOY, 7, s) for s in "AB")
    assert all({x, y} == {1, 7} for x, y in zip(a, b, strict=True)) and a.count(1) == len(TOY.edges)


def test_stripped_products_and_sums_keep_integers():
    key = cipher.keygen(512, 32, 32, 3)
    rng = random.Random(1)
    ms = [rng.choice([1, key.q]) for _ in range(4)]
    rs = [rng.getrandbits(32) | 1 for _ in ms]
    cs = [cipher.Tagged(cipher.encrypt(key, m, r)) for m, r in zip(ms, rs, strict=True)]
    total, whole = cs[0], cs[0]
    for c in cs[1:]:
        total, whole = cipher.plus(key.p, total, c), cipher.product(key.p, whole, c)
    plain = [m * r for m, r in zip(ms, rs, strict=True)]
    assert cipher.strip(key, total.value, 1) == sum(plain)
    assert whole.factors == 4 and cipher.strip(key, whole.value, 4) == plain[0] * plain[1] * plain[2] * plain[3]
    with pytest.raises(ValueError):
        cipher.plus(key.p, total, whole)
    assert cipher.encrypt(key, 1) != cipher.encrypt(key, 1)
    # beyond the bound the integer no longer fits under p
    long = cipher.Tagged(cipher.encrypt(key, key.q, 2**32 - 1))
    for _ in range(8):
        long = cipher.product(key.p, long, cipher.Tagged(cipher.encrypt(key, key.q, 2**32 - 1)))
    assert cipher.strip(key, long.value, long.factors) != (key.q * (2**32 - 1)) ** 9


def test_package_guards():
    key = cipher.keygen(512, 32, 32, 3)
    big = cq.QueryGraph.of(range(6), [(i, i + 1) for i in range(5)])
    root = cq.choose_root(big, {})
    with pytest.raises(ValueError):
        cq.package(big, key, root, scheme="B")
    with pytest.raises(ValueError):
        cq.package(big, key, root, scheme="A", pack=9)
    eq = cq.package(TOY, key, cq.choose_root(TOY, {}), pack=5)
    assert eq.labels == (0, 1, 2, 2) and len(eq.cells) == 6 and eq.scheme == "B"
    assert not any(isinstance(v, cipher.ClientKey) for v in vars(eq).values())


@pytest.mark.parametrize("scheme", "AB")
def test_verifier_tells_valid_mappings(scheme):
    """Every mapped mask of four slots: a hit if and only if no query edge is missing."""
    key = cipher.keygen(1024, 32, 32, 5)
    eq = cq.package(TOY, key, cq.choose_root(TOY, {}), scheme=scheme)
    parts = verify.tables(eq.cells, eq.filler, eq.p, scheme == "B")
    for mask in range(64):
        r = verify.one(mask, parts, eq.p, scheme == "B")
        left = cipher.strip(key, r, 6 if scheme == "B" else 1) % key.q
        assert ((left != 0) if scheme == "B" else (left == 0)) == (TOY.in_slots().mask & ~mask == 0)


def test_codes_agree_on_isomorphism():
    labels = (0, 1, 1, 1)
    perms = [slots.gather(4, p) for p in slots.permutations(labels)]
    masks = [x for x in range(64) if slots.connected(4, x)]
    least = {x: min(slots.permuted(x, b) for b in perms) for x in masks}
    dfs = {x: shapes.min_dfs_code(labels, x) for x in masks}
    for x, y in itertools.combinations(masks, 2):
        assert (least[x] == least[y]) == (dfs[x] == dfs[y])
    assert 63 in shapes.spanning_subgraphs(63, 4) and len(shapes.spanning_subgraphs(63, 4)) == 38


def test_server_side_knows_no_keys():
    top = pathlib.Path(workloads.__file__).parents[1]
    for part in ("operators", "functions", "sources", "streaming"):
        for f in (top / part).glob("*.py"):
            assert not re.search(r"ClientKey|from \.\.client|QueryGraph", f.read_text()), f
    assert "ClientKey" not in (top / "plans" / "engine.py").read_text()


def test_patterns():
    assert all(q.m == len(q.labels) for q in workloads.patterns().values())


def test_components_that_have_not_settled_are_an_error(spark):
    """A path whose smallest id lies at its end."""
    ids = [1, 30, 7, 22, 15, 9, 28, 3, 19, 12]
    g = from_edges(spark.createDataFrame(list(zip(ids, ids[1:], strict=False)), "a long, b long"))
    with pytest.raises(RuntimeError):
        g.components(rounds=1)
    assert {tuple(r) for r in g.components().collect()} == {(i, 1) for i in ids}
