"""Grown workloads over four views: many queries as rows, one plan a stage for all of them.

Sizes 2 to 8, grown breadth-first and depth-first, are run through the whole private path by
`operators.batch`; each measure is a query with a DuckDB twin that grows the same queries and
repeats every stage in its own way. A measure runs the stages it needs, each once; registered
queries begin with `forget`, which clears them.
"""

from __future__ import annotations

import functools
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..client import query as client
from ..client import reader
from ..client.cipher import ClientKey, keygen, residue_column
from ..operators import batch, bundles
from ..operators.batch import Asked
from ..operators.bundles import Bundles
from ..operators.graph import LabeledGraph, cut_lineage
from ..operators.package import EncryptedQuery
from . import catalogue, exact, grid_sql, workloads

SIZES = tuple(range(2, 9))
KINDS = ("bfs", "dfs")
VIEWS = ("copart", "codoc", "trade", "users")
COUNT = 4  # start vertices a view and kind
LIMIT = 100_000  # mappings a ball, beyond which it is shipped
DELTA = 5
SCHEME_SIZE = 6
_staged: dict[tuple, "Staged"] = {}


@dataclass
class Staged:
    """The stages of one workload, each run once for all queries when it is first asked for.
    `queries` and `packages` stay with the client, who takes the balls over the limit with
    `ship`."""

    graph: LabeledGraph
    queries: dict[str, client.QueryGraph]
    packages: dict[str, EncryptedQuery]
    asked: Asked
    limit: int = LIMIT
    ship: bool = False

    @cached_property
    def made(self) -> Bundles:
        return Bundles.of(self.asked)

    @cached_property
    def found(self) -> bundles.Found:
        return bundles.find(self.graph, self.asked, self.made, self.limit, ship=self.ship)

    def _by_query(self, df: DataFrame) -> DataFrame:
        """Rows of classes as rows of the queries."""
        named = self.asked.table.sparkSession.createDataFrame(list(self.made.named), "qid string, class int")
        return df.join(batch.small(named, len(self.queries)), "class").drop("class")

    @property
    def sizes(self) -> DataFrame:
        """(qid, s, before, after, shipped) of every ball."""
        return self._by_query(self.found.sizes)

    @property
    def shipped(self) -> DataFrame:
        """(qid, s) of balls to ship."""
        return self.sizes.where("shipped").select(*batch.KEYS)

    @cached_property
    def shipped_hits(self) -> DataFrame:
        """(qid) of queries that the client finds in a shipped ball."""
        return cut_lineage(reader.match_balls(self._by_query(self.found.sent), self.queries))

    @cached_property
    def perms(self) -> DataFrame:
        return cut_lineage(batch.permutation_table(self.asked))

    @cached_property
    def coded(self) -> DataFrame:
        """Coded matchings."""
        return cut_lineage(batch.shapes_of(self._by_query(self.found.sets), self.asked, self.perms))

    def named(self) -> DataFrame:
        """(qid, kind, n)."""
        spark = self.asked.table.sparkSession
        return batch.small(spark.createDataFrame([(k, k[:3] + "+" * ("+" in k), q.m) for k, q in self.queries.items()], "qid string, kind string, n int"), len(self.queries))


def opaque(queries: dict[str, client.QueryGraph], histogram: dict[int, int]) -> dict[str, EncryptedQuery]:
    """Packages without ciphertexts, for stages that need labels only."""
    out = {}
    for qid, q in queries.items():
        root = client.choose_root(q, histogram)
        out[qid] = EncryptedQuery(qid, q.in_slots().labels, root.label, root.height, (), 0, "B", 100, 2)
    return out


def encrypted(queries: dict[str, client.QueryGraph], histogram: dict[int, int], key: ClientKey, scheme: str | None = None, c: int | None = SCHEME_SIZE, pack: int | None = None) -> dict[str, EncryptedQuery]:
    return {qid: client.package(q, key, client.choose_root(q, histogram), scheme, c, pack, qid) for qid, q in queries.items()}


def staged(spark: SparkSession, sf_dir: str, view: str, sizes: tuple[int, ...] = SIZES, count: int = COUNT, more: bool = False, kinds: tuple[str, ...] = KINDS) -> Staged:
    """The grown workload of a view; with `more` also each query with one edge more, whose
    answer may be no."""
    key = (spark.sparkContext.applicationId, sf_dir, view, sizes, count, more, kinds)
    if key not in _staged:
        g = catalogue.graph(spark, sf_dir, view)
        queries = workloads.grow_sizes(g, kinds, sizes, count)
        if more:
            queries |= {k.replace("-", "+-"): x for k, q in queries.items() if (x := workloads.one_edge_more(q))}
        packages = opaque(queries, catalogue.histogram(g))
        _staged[key] = Staged(g, queries, packages, Asked.of(spark, packages), ship=more)
    return _staged[key]


def forget() -> None:
    _staged.clear()


def _over_views(one: Callable[[Staged], DataFrame], **options) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Views are staged side by side: most of their many jobs leave cores free."""

        def rows(view: str) -> DataFrame:
            return one(staged(spark, sf_dir, view, **options)).withColumn("view", F.lit(view))

        with ThreadPoolExecutor(len(VIEWS)) as threads:
            return functools.reduce(DataFrame.unionByName, threads.map(rows, VIEWS))

    return run


def _share(part: Column, whole: Column) -> Column:
    return F.round(100.0 * part / F.greatest(F.lit(1), whole), 6)


def queries_of(st: Staged) -> DataFrame:
    """(qid, labels, edge_mask, ls, h): the workload itself."""
    rows = [(qid, ",".join(map(str, eq.labels)), st.queries[qid].in_slots().mask, eq.root_label, eq.height) for qid, eq in st.packages.items()]
    return st.asked.table.sparkSession.createDataFrame(rows, "qid string, labels string, edge_mask long, ls int, h int")


def nc(st: Staged) -> DataFrame:
    """(kind, n, balls, vertices, removed, pct): dominance pruning, the mean share of a ball."""
    return st.sizes.join(st.named(), "qid").groupBy("kind", "n").agg(
        F.count("*").alias("balls"), F.sum("before").alias("vertices"), F.sum(F.col("before") - F.col("after")).alias("removed"),
        F.round(F.avg(100.0 * (F.col("before") - F.col("after")) / F.col("before")), 6).alias("pct"))


def overflow(st: Staged) -> DataFrame:
    """(kind, n, queries, balls, shipped, overflowed): queries with a ball over the limit."""
    n = st.sizes.groupBy("qid").agg(F.count("*").alias("balls"), F.count_if("shipped").alias("shipped"))
    each = st.named().join(n, "qid", "left").na.fill(0)
    return each.groupBy("kind", "n").agg(F.count("*").alias("queries"), F.sum("balls").alias("balls"), F.sum("shipped").alias("shipped"), F.count_if(F.col("shipped") > 0).alias("overflowed"))


def cache(st: Staged) -> DataFrame:
    """(kind, n, sets, iso, and what is left with insertion of subgraphs up to delta 3 and 5, in
    any order and in order of discovery): matchings and the shapes that must be verified."""
    counts = st.coded.groupBy("qid").agg(F.count("*").alias("sets"))
    for name, options in (("iso", {}), ("maximal3", {"mode": "sub", "delta": 3}), ("maximal5", {"mode": "sub"}), ("sequential5", {"mode": "sub", "policy": "sequential"})):
        kept = batch.cache(st.coded, st.perms, st.asked, **options).groupBy("qid").agg(F.count("*").alias(name))
        counts = counts.join(kept, "qid")
    each = counts.join(st.named(), "qid").groupBy("kind", "n").agg(*[F.sum(c).alias(c) for c in ("sets", "iso", "maximal3", "maximal5", "sequential5")])
    return each.withColumn("pct", _share(F.col("sets") - F.col("maximal5"), F.col("sets")))


def mapped(st: Staged, use_twins: bool = True) -> DataFrame:
    return batch.enumerate_mappings(batch.cache(st.coded, st.perms, st.asked, "sub", DELTA), st.perms, use_twins)


def nec(st: Staged) -> DataFrame:
    """(kind, n, mappings, kept, pct): what twins save."""
    every = mapped(st, False).groupBy("qid").agg(F.count("*").alias("mappings")).join(mapped(st).groupBy("qid").agg(F.count("*").alias("kept")), "qid")
    return every.join(st.named(), "qid").groupBy("kind", "n").agg(F.sum("mappings").alias("mappings"), F.sum("kept").alias("kept")).withColumn("pct", _share(F.col("mappings") - F.col("kept"), F.col("mappings")))


def messages(st: Staged, key: ClientKey, **package) -> DataFrame:
    """Real messages of the workload, under the scheme that is asked for."""
    packages = {qid: client.package(st.queries[qid], key, client.Root(eq.root_label, eq.height, 0), qid=qid, **package) for qid, eq in st.packages.items()}
    return batch.verify(mapped(st), packages)


def bytes_sent(st: Staged) -> DataFrame:
    """(kind, n, scheme, mappings, messages, bytes) counted on the messages made; c = 6, 100
    mappings a message under B and 10 under A."""
    made = messages(st, keygen(2048, 32, 32), c=SCHEME_SIZE).join(st.named(), "qid")
    return made.groupBy("kind", "n", "scheme").agg(F.sum("packed").cast("long").alias("mappings"), F.count("*").alias("messages"), F.sum(F.length("value")).cast("long").alias("bytes"))


def pack_sweep(st: Staged) -> DataFrame:
    """(pack, messages, bytes): depth-first queries of the largest size under B, for packs of 10
    to 100; the message bound allows B up to eight vertices."""
    few = [qid for qid, q in st.queries.items() if qid.startswith("dfs") and q.m == max(SIZES)]
    spark, key = st.asked.table.sparkSession, keygen(2048, 32, 32)
    packages = {qid: client.package(st.queries[qid], key, client.Root(st.packages[qid].root_label, st.packages[qid].height, 0), "B", qid=qid) for qid in few}
    packs = spark.createDataFrame([(qid, pack) for qid in few for pack in range(10, 101, 10)], "qid string, pack int")
    made = batch.verify(mapped(st).where(F.col("qid").isin(few)), packages, packs)
    return made.groupBy("pack").agg(F.count("*").alias("messages"), F.sum(F.length("value")).cast("long").alias("bytes"))


def read(made: DataFrame, key: ClientKey) -> DataFrame:
    """(qid, hit) from messages, on the client's side."""
    hit = F.when(F.col("scheme") == "A", F.col("residue") == 0).otherwise(F.col("residue") != 0)
    return made.withColumn("residue", residue_column(key, "value", "factors")).groupBy("qid").agg(F.bool_or(hit).alias("hit"))


def answers(st: Staged, scheme: str) -> DataFrame:
    """(qid, answer) by messages under one scheme and by what the client finds in shipped
    balls; neither is no match."""
    key = keygen(2048, 32, 32)
    hits = read(messages(st, key, scheme=scheme), key)
    both = st.asked.table.select("qid").join(hits, "qid", "left").join(st.shipped_hits.withColumn("plain", F.lit(True)), "qid", "left")
    return both.select("qid", (F.coalesce("hit", F.lit(False)) | F.coalesce("plain", F.lit(False))).alias("answer"))


def grown_hits(st: Staged) -> DataFrame:
    """(kind, n, queries, hits): grown queries without shipped balls and how many of them the
    messages find, B up to six vertices and A beyond; all of them, as they were grown."""
    key = keygen(2048, 32, 32)
    hits = read(messages(st, key, c=SCHEME_SIZE), key)
    own = st.named().join(st.shipped.select("qid").distinct(), "qid", "left_anti").join(hits, "qid", "left")
    return own.groupBy("kind", "n").agg(F.count("*").alias("queries"), F.count_if(F.coalesce("hit", F.lit(False))).alias("hits"))


def verdicts(st: Staged) -> DataFrame:
    """(kind, n, method, queries, found): grown queries and the same with one edge more (kind
    with a plus) by messages under A and B with the balls that are shipped, and by the plain
    baselines."""
    g = LabeledGraph(st.graph.vertices, cut_lineage(st.graph.restricted(st.asked.used)))  # read by every step of the baselines
    own = st.named()
    plain = {"join": exact.match_batch(g, st.queries), "refine": exact.match_batch(g, st.queries, exact.refine_batch(g, st.queries))}
    found = {m: t.select("qid").distinct().withColumn("answer", F.lit(True)) for m, t in plain.items()} | {m: answers(st, m) for m in "AB"}
    out = None
    for method, t in found.items():
        one = own.join(t, "qid", "left").groupBy("kind", "n").agg(F.count("*").alias("queries"), F.count_if(F.coalesce("answer", F.lit(False))).alias("found")).withColumn("method", F.lit(method))
        out = one if out is None else out.unionByName(one)
    return out


VERDICT_SIZES = (3, 4)


def both() -> dict[str, tuple[Callable, str | None]]:
    """Name to query and SQL."""
    of = grid_sql
    plans = {
        "w_queries": (queries_of, of.queries_sql(), SIZES, {}),
        "w_nc": (nc, of.nc_sql(), SIZES, {}),
        "w_overflow": (overflow, of.overflow_sql(), SIZES, {}),
        "w_cache": (cache, of.cache_counts_sql(), SIZES, {}),
        "w_nec": (nec, of.nec_sql(), SIZES, {}),
        "w_bytes": (bytes_sent, of.bytes_sql(SCHEME_SIZE), SIZES, {}),
        "w_pack_sweep": (pack_sweep, of.sweep_sql(max(SIZES)), SIZES, {"sizes": SIZES[-1:], "kinds": ("dfs",)}),  # no other queries enter it
        "w_hits": (grown_hits, of.hits_sql(), SIZES, {}),
        "w_verdict": (verdicts, of.verdict_sql(max(VERDICT_SIZES)), VERDICT_SIZES, {"more": True}),
    }
    out = {}
    for name, (one, select, sizes, options) in plans.items():
        parts = [f"select '{view}' as view, * from ({of.whole(view, KINDS, sizes, COUNT, LIMIT, DELTA, select)})" for view in VIEWS]
        out[name] = _over_views(one, **{"sizes": sizes, **options}), "\nunion all\n".join(parts)
    return out
