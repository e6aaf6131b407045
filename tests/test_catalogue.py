"""Registered queries held against their SQL or plain counts on rows that the given tables lack."""

import math

import duckdb
import pytest

import __spark_entry__
from blindgraph.operators.graph import LabeledGraph, from_edges
from blindgraph.operators import batch
from blindgraph.plans import catalogue, grid, surround

DATA = "/root/testdata/sf0.001"


def _given(spark, monkeypatch, vertices=None, pairs=None):
    """The queries' graph, instead of a view of the tables."""
    g = LabeledGraph(vertices, None) if pairs is None else from_edges(spark.createDataFrame(pairs, "a long, b long"))
    for module in (catalogue, surround):
        monkeypatch.setattr(module, "graph", lambda *_: g)
    return g


def test_products_beyond_a_double(spark, monkeypatch):
    """A vertex whose product of labels a double does not hold exactly is left out, as in SQL."""
    hub, leaves = 0, range(1, 18)
    pairs = [(hub, x) for x in leaves] + [(x, 100 + 10 * x + k) for x in leaves for k in range(9)]  # 17 labels of 10
    _given(spark, monkeypatch, pairs=pairs)
    run, sql = surround.both()["op_udaf_mod_product"]
    db = duckdb.connect()
    near = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = {v: math.prod(len(near[x]) for x in near[v]) for v in near}
    db.execute("create table ee as select * from (values " + ", ".join(f"({v}, {len(near[x])})" for v in near for x in near[v]) + ") t(src, dst_label)")
    held = dict(db.execute("select src" + sql.rsplit("select src", 1)[1]).fetchall())
    assert dict(map(tuple, run(spark, DATA).collect())) == held == {v: n % 97 for v, n in want.items() if n < 9e15}
    assert hub not in held


def _vertices(spark, counts):
    """Vertices of given labels and numbers."""
    out = None
    for label, n in counts.items():
        one = spark.range(n).selectExpr(f"id * 16 + {label} as id", f"{label} as label", f"{label} as degree")
        out = one if out is None else out.unionByName(one)
    return out


def test_more_pairs_than_any_limit(spark, monkeypatch):
    """All pairs come, however many: here over 100 million, where the query used to refuse."""
    _given(spark, monkeypatch, _vertices(spark, {6: 10_100, 4: 10_000}))
    assert catalogue.both()["naive_rows"][0](spark, DATA).count() == 101_000_000


@pytest.mark.parametrize("n", [40_000, 60_000])
def test_space_beyond_a_long(spark, monkeypatch, n):
    """The number of assignments is exact on both sides of 2**63, and a long below it."""
    _given(spark, monkeypatch, _vertices(spark, {3: n, 4: n, 6: n}))
    got = catalogue.both()["naive_space"][0](spark, DATA)
    assert int(got.first()["n"]) == n**3 * (n - 1)
    assert (got.dtypes[0][1] == "bigint") == (n**3 * (n - 1) < 2**63)


def _bytes_read(spark):
    """Input of all stages so far, as Spark's tasks have counted it."""
    g = spark.sparkContext._gateway
    stages = spark._jsc.sc().statusStore().stageList(None, False, False, g.new_array(g.jvm.double, 0), g.jvm.java.util.ArrayList())
    return sum(stages.apply(i).inputBytes() for i in range(stages.size()))


def test_each_query_reads_its_tables(spark):
    """A query's tasks read the table also after another query has made the same graph."""
    every = __spark_entry__.queries()
    for name in ("ball_quota_copart", "cache_hashes", "cache_sub"):
        before = _bytes_read(spark)
        every[name](spark, DATA).collect()
        assert _bytes_read(spark) > before, name


def test_measures_run_no_stage_they_do_not_need(spark, monkeypatch):
    """The workload itself needs no ball, pruning no matching."""

    def stop(*_, **__):
        raise AssertionError("not needed")

    every = __spark_entry__.queries()
    monkeypatch.setattr(grid, "VIEWS", ("geo",))
    monkeypatch.setattr(batch, "enumerate_sets", stop)
    assert every["w_nc"](spark, DATA).count() > 0
    monkeypatch.setattr(batch, "balls", stop)
    assert every["w_queries"](spark, DATA).count() > 0
