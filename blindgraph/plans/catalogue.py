"""Named queries over the given tables, and the same in DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..client import query as client
from ..client import reader
from ..client.cipher import keygen
from ..functions import bounds, slots
from ..functions.modmath import mod_product, mod_sum
from ..operators import candidates, dominance, mappings, matchings, shapes
from ..operators.graph import LabeledGraph, from_edges
from ..operators.package import EncryptedQuery
from ..sources.views import VIEW_SQL, VIEWS
from . import engine, exact, metrics, privacy, workloads

Query = Callable[[SparkSession, str], DataFrame]
_graphs: dict[tuple, LabeledGraph] = {}

#: Patterns with the root (label, height) that the rule gives on the view.
ROOTS = {"star4": (4, 2), "paw_same": (3, 2), "path4": (3, 2), "path3": (1, 2), "triangle": (4, 2), "path5": (4, 2)}
SMALL_MODULUS = 1009
REPEATED = (0, 1, 1, 2)


def graph(spark: SparkSession, sf_dir: str, view: str = "copart") -> LabeledGraph:
    """The view as a graph, materialised once until `forget`: registered queries begin with it."""
    key = (spark.sparkContext.applicationId, sf_dir, view)
    if key not in _graphs:
        _graphs[key] = from_edges(VIEWS[view](spark, sf_dir), held=True)
    return _graphs[key]


def forget() -> None:
    """Later graphs are made from the tables again."""
    _graphs.clear()


def histogram(g: LabeledGraph) -> dict[int, int]:
    return {r["label"]: r["n"] for r in g.label_histogram().collect()}


def opaque(name: str) -> EncryptedQuery:
    """A package without ciphertexts, for the stages that need labels only."""
    q = workloads.pattern(name).in_slots()
    label, height = ROOTS[name]
    return EncryptedQuery(name, q.labels, label, height, (), 0, "B", 100, 2)


# --- SQL of the stages -------------------------------------------------------------------


def graph_sql(view: str = "copart") -> str:
    return f"""p as ({VIEW_SQL[view]}),
e as (select a as src, b as dst from p union select b, a from p),
d as (select src as id, count(*)::int as degree from e group by src),
ee as (select e.src, e.dst, x.degree as src_label, y.degree as dst_label from e join d x on x.id = e.src join d y on y.id = e.dst)"""


def ball_sql(name: str, view: str = "copart") -> str:
    eq = opaque(name)
    few = ", ".join(map(str, eq.quota))
    hops = [f"h0 as (select id as s, id as v from d where degree = {eq.root_label})"]
    for k in range(1, eq.height + 1):
        hops.append(f"h{k} as (select distinct h.s, ee.dst as v from h{k - 1} h join ee on ee.src = h.v where ee.src_label in ({few}) and ee.dst_label in ({few}))")
    union = " union all ".join(f"select s, v, {k} as hop from h{k}" for k in range(eq.height + 1))
    having = " and ".join(f"count(*) filter (where d.degree = {x}) >= {n}" for x, n in eq.quota.items())
    return f"""{graph_sql(view)},
{", ".join(hops)},
reached as (select s, v, min(hop)::int as hop from ({union}) group by s, v),
full_balls as (select s from reached join d on d.id = v group by s having {having}),
bv as (select r.s, r.v, d.degree as label, r.hop from reached r join d on d.id = r.v where r.s in (select s from full_balls)),
be as (select x.s, x.v as a, y.v as b, ee.src_label as a_label, ee.dst_label as b_label from bv x join ee on ee.src = x.v join bv y on y.s = x.s and y.v = ee.dst),
bd as (select s, a, count(*) as degree from be group by s, a)"""


PAIR_SQL = """
dp as (
    select x.s, x.v as low, y.v as high, case when exists (select 1 from be t where t.s = x.s and t.a = x.v and t.b = y.v) then 'clique' else 'indep' end as kind
    from bv x join bv y on y.s = x.s and y.label = x.label and y.v <> x.v
    join bd i on i.s = x.s and i.a = x.v join bd j on j.s = y.s and j.a = y.v
    where (i.degree < j.degree or (i.degree = j.degree and x.v < y.v))
      and not exists (select 1 from be n where n.s = x.s and n.a = x.v and n.b <> y.v
                      and not exists (select 1 from be k where k.s = x.s and k.a = y.v and k.b = n.b)))"""


def gone_sql(name: str) -> str:
    eq = opaque(name)
    need = " ".join(f"when {x} then {n}" for x, n in eq.quota.items())
    return f"{PAIR_SQL},\ngone as (select dp.s, dp.low as v from dp join bv on bv.s = dp.s and bv.v = dp.low where dp.low <> dp.s group by dp.s, dp.low, bv.label having count(*) >= case bv.label {need} end)"


def sets_sql(name: str) -> str:
    """sets(s, members, edge_mask): every choice of ball vertices in slot order that holds the
    anchor and is connected, tested by spreading from slot to slot."""
    eq = opaque(name)
    m = eq.m
    tables = ", ".join(f"bv x{i}" for i in range(m))
    cond = [f"x0.label = {eq.labels[0]}"]
    for i in range(1, m):
        cond += [f"x{i}.s = x0.s", f"x{i}.label = {eq.labels[i]}"]
        if eq.labels[i] == eq.labels[i - 1]:
            cond.append(f"x{i - 1}.v < x{i}.v")
    cond.append("(" + " or ".join(f"x{i}.v = x0.s" for i in range(m) if eq.labels[i] == eq.root_label) + ")")
    bits = [f"case when (x{i}.s, x{i}.v, x{j}.v) in (select (s, a, b) from be) then {1 << slots.bit(m, i, j)} else 0 end" for i, j in slots.pairs(m)]
    names = ", ".join(f"x{i}.v as v{i}" for i in range(m))
    good = ", ".join(str(x) for x in range(1 << len(slots.pairs(m))) if slots.connected(m, x))
    members = "concat_ws(',', " + ", ".join(f"v{i}" for i in range(m)) + ")"
    return f"""every as (select x0.s as s, {names}, ({" + ".join(bits)})::bigint as edge_mask from {tables} where {" and ".join(cond)}),
sets as (select min(s) as s, {members} as members, any_value(edge_mask) as edge_mask from every where edge_mask in ({good}) group by members)"""


def permuted_sql(m: int, perm: tuple[int, ...], mask: str) -> str:
    return "(" + " + ".join(f"((({mask} >> {b}) & 1) << {p})" for p, b in enumerate(slots.gather(m, perm))) + ")::bigint"


def codes_sql(name: str) -> str:
    eq = opaque(name)
    every = [permuted_sql(eq.m, perm, "edge_mask") for perm in slots.permutations(eq.labels)]
    return f"coded as (select *, {'least(' + ', '.join(every) + ')' if len(every) > 1 else every[0]} as code from sets)"


def mapped_sql(name: str, twins: bool, source: str = "(select distinct code from coded)") -> str:
    """mapped(code, perm_id, mapped_mask); twins by comparing neighbours."""
    eq = opaque(name)
    m, parts = eq.m, []
    for k, perm in enumerate(slots.permutations(eq.labels)):
        cond = []
        if twins:
            for i, j in slots.pairs(m):
                if eq.labels[i] == eq.labels[j] and perm.index(i) > perm.index(j):
                    same = " and ".join(f"((code >> {slots.bit(m, i, x)}) & 1) = ((code >> {slots.bit(m, j, x)}) & 1)" for x in range(m) if x not in (i, j))
                    cond.append(f"not ({same or 'true'})")
        where = f" where {' and '.join(cond)}" if cond else ""
        parts.append(f"select code, {k} as perm_id, {permuted_sql(m, perm, 'code')} as mapped_mask from {source}{where}")
    return f"mapped as ({' union all '.join(parts)})"


def match_sql(name: str, select: str = "count(*) as mappings") -> str:
    """The plain pattern as one join, an independent path."""
    q = workloads.pattern(name)
    tables = ", ".join(f"d x{v}" for v in range(q.m))
    cond = [f"x{v}.degree = {q.labels[v]}" for v in range(q.m)]
    cond += [f"x{i}.id <> x{j}.id" for i, j in slots.pairs(q.m) if q.labels[i] == q.labels[j]]
    edges = ", ".join(f"e e{k}" for k in range(len(q.edges)))
    cond += [f"e{k}.src = x{i}.id and e{k}.dst = x{j}.id" for k, (i, j) in enumerate(sorted(q.edges))]
    return f"select {select} from {tables}, {edges} where {' and '.join(cond)}"


# --- the stages as queries ----------------------------------------------------------------


def _balls(spark: SparkSession, sf_dir: str, name: str = "star4", view: str = "copart") -> candidates.Balls:
    return candidates.balls(graph(spark, sf_dir, view), opaque(name)).materialized()


def _text(members: str = "members") -> F.Column:
    return F.concat_ws(",", F.transform(f"{members}.v", lambda v: v.cast("string"))).alias("members")


def _sets(spark: SparkSession, sf_dir: str, name: str, view: str = "copart") -> DataFrame:
    return matchings.enumerate_sets(_balls(spark, sf_dir, name, view), opaque(name))


def _coded(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    perms = shapes.permutation_table(spark, opaque(name).labels)
    return shapes.perm_code(engine.cut_lineage(_sets(spark, sf_dir, name)), perms), perms


def _mapped(spark: SparkSession, sf_dir: str, name: str, twins: bool) -> DataFrame:
    coded, perms = _coded(spark, sf_dir, name)
    return mappings.enumerate_mappings(shapes.cache(coded, perms, "iso"), perms, opaque(name).labels, twins)


def verdicts(spark: SparkSession, sf_dir: str, names: tuple[str, ...], scheme: str | None, view: str = "copart", c: int | None = None, sw: engine.Switches = engine.Switches(), seed: int | None = None) -> DataFrame:
    """(qid, scheme, answer) by the private path, whole: package, server, client."""
    g, key = graph(spark, sf_dir, view), keygen(2048, 32, 32, seed)
    hist, rows = histogram(g), []
    for name in names:
        q = workloads.pattern(name)
        eq = client.package(q, key, client.choose_root(q, hist), scheme=scheme, c=c, qid=name)
        r = engine.run(g, eq, sw, lambda m: reader.verdict(m, key), lambda v, e, q=q: reader.match_shipped(v, e, q))
        rows.append((name, eq.scheme, bool(r.hit)))
    return spark.createDataFrame(rows, "qid string, scheme string, answer boolean")


def verdict_sql(names: tuple[str, ...], schemes: tuple[str, ...]) -> str:
    parts = [f"select '{n}' as qid, '{s}' as scheme, exists ({match_sql(n, '1')}) as answer" for n, s in zip(names, schemes, strict=True)]
    return f"with {graph_sql()} " + " union all ".join(parts)


def root_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    hist = histogram(graph(spark, sf_dir))
    rows = [(n, r.label, r.height, r.vertex) for n, q in workloads.patterns().items() for r in [client.choose_root(q, hist)]]
    return spark.createDataFrame(rows, "qid string, ls int, h int, vertex int")


def _root_sql() -> str:
    edges, labels = [], []
    for n, q in workloads.patterns().items():
        edges += [f"('{n}', {i}, {j})" for e in q.edges for i, j in (e, e[::-1])]
        labels += [f"('{n}', {v}, {x})" for v, x in enumerate(q.labels)]
    return f"""with recursive {graph_sql()},
qe(qid, u, v) as (values {", ".join(edges)}), ql(qid, u, label) as (values {", ".join(labels)}),
walk as (select qid, u as root, u as pos, 0 as n from ql union select w.qid, w.root, q.v, w.n + 1 from walk w join qe q on q.qid = w.qid and q.u = w.pos where w.n < 7),
far as (select qid, root, max(n) as h from (select qid, root, pos, min(n) as n from walk group by all) group by qid, root),
hist as (select degree as label, count(*) as n from d group by degree),
able as (select f.qid, f.root, f.h, l.label, coalesce(hist.n, 0) as n, max(f.h) over (partition by f.qid) as top from far f join ql l on l.qid = f.qid and l.u = f.root left join hist on hist.label = l.label),
placed as (select *, row_number() over (partition by qid order by case when top < 2 then 0 else h end, n, root) as k from able where h >= 2 or top < 2)
select qid, label::int as ls, greatest(h, 2)::int as h, root::int as vertex from placed where k = 1"""


def encoding(scheme: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        m = F.size("labels")
        i = F.explode(F.sequence(F.lit(0), m - 2))
        df = client.query_table(spark, workloads.patterns()).select("qid", "edge_mask", m.alias("m"), i.alias("i"))
        df = df.select("*", F.explode(F.sequence(F.col("i") + 1, F.col("m") - 1)).alias("j"))
        bit = F.expr("cast(i * m - i * (i + 1) div 2 + (j - i - 1) as int)")
        is_edge = df.withColumn("bit", bit).withColumn("is_edge", F.expr("shiftright(edge_mask, bit) & 1L") == 1)
        return is_edge.select("qid", "i", "j", (~F.col("is_edge") if scheme == "A" else F.col("is_edge")).alias("is_q"))

    return run


def _encoding_sql(scheme: str) -> str:
    rows = [f"('{n}', {i}, {j}, {str(((i, j) in q.edges) == (scheme == 'B')).lower()})" for n, q in workloads.patterns().items() for i, j in slots.pairs(q.m)]
    return f"select * from (values {', '.join(rows)}) t(qid, i, j, is_q)"


def ball_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = candidates.bound(_balls(spark, sf_dir).vertices, opaque("star4"))
    return b.select("s", F.col("bound").cast("long").alias("bound"))


def _bound_sql() -> str:
    eq = opaque("star4")
    factors = [f"greatest(count(*) filter (where label = {x}) - {i}, 0)" for x, n in eq.quota.items() for i in range(n)]
    return f"with {ball_sql('star4')} select s, ({' * '.join(factors)})::bigint as bound from bv group by s"


def overflow_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    run, ship = candidates.split_overflow(_balls(spark, sf_dir), opaque("star4"), 4)
    both = [b.vertices.select("s").distinct().withColumn("ship", F.lit(f)) for b, f in ((run, False), (ship, True))]
    return both[0].unionByName(both[1])


def violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    mask = workloads.pattern("star4").in_slots().mask
    return _mapped(spark, sf_dir, "star4", False).select("code", "perm_id", mappings.violations(mask).cast("long").alias("n"))


def _mapped_with(name: str, twins: bool) -> str:
    return f"with {ball_sql(name)}, {sets_sql(name)}, {codes_sql(name)}, {mapped_sql(name, twins)}"


def _violation(name: str) -> str:
    return f"bit_count({workloads.pattern(name).in_slots().mask} & ~mapped_mask)"


def algebra(scheme: str) -> Query:
    """What messages hold when every random number is 1, modulo q: under A the product of the
    numbers of violations, under B the number of valid mappings."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        mask = workloads.pattern("star4").in_slots().mask
        each = _mapped(spark, sf_dir, "star4", False).select("code", mappings.violations(mask).cast("long").alias("n"))
        if scheme == "A":
            return each.groupBy("code").agg(mod_product(SMALL_MODULUS)("n").alias("value"))
        return each.select("code", (F.col("n") == 0).cast("long").alias("n")).groupBy("code").agg(mod_sum(SMALL_MODULUS)("n").alias("value"))

    return run


def message_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _mapped(spark, sf_dir, "star4", True).agg(F.count("*").alias("mappings"))
    packs = F.explode(F.array(*[F.struct(F.lit(s).alias("scheme"), F.lit(m).alias("pack")) for s, m in (("A", 10), ("B", 100))]))
    sized = n.select("mappings", packs.alias("x")).select("x.scheme", "mappings", F.ceil(F.col("mappings") / F.col("x.pack")).cast("long").alias("messages"))
    return sized.withColumn("bytes", F.col("messages") * 256)


def message_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _mapped(spark, sf_dir, "star4", True).agg(F.count("*").alias("mappings"))
    sized = n.select("mappings", F.explode(F.sequence(F.lit(10), F.lit(100), F.lit(10))).alias("pack")).withColumn("messages", F.ceil(F.col("mappings") / F.col("pack")).cast("long"))
    return sized.select("pack", "messages", (F.col("messages") * 256).alias("bytes"))


def naive_space(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The number of assignments: a long as in SQL where it fits, else a decimal of 38 digits."""
    n = exact.all_assignments(graph(spark, sf_dir), workloads.pattern("star4").labels).first()[0]
    return spark.createDataFrame([(int(n),)], "n long") if n < 1 << 63 else spark.createDataFrame([(n,)], "n decimal(38,0)")


def nc_pct(spark: SparkSession, sf_dir: str) -> DataFrame:
    cs = _balls(spark, sf_dir)
    gone = dominance.dropped(cs, opaque("star4")).groupBy("s").agg(F.count("*").alias("gone"))
    each = cs.vertices.groupBy("s").agg(F.count("*").alias("n")).join(gone, "s", "left")
    return each.agg(F.count("*").alias("balls"), F.round(F.avg(100.0 * F.coalesce("gone", F.lit(0)) / F.col("n")), 6).alias("pct"))


def cache_pct(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, _ = _coded(spark, sf_dir, "star4")
    return coded.agg(F.count("*").alias("sets"), F.count_distinct("code").alias("shapes")).withColumn("pct", F.round(100.0 * (1 - F.col("shapes") / F.col("sets")), 6))


def nec_pct(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, perms = _coded(spark, sf_dir, "star4")
    codes = engine.cut_lineage(shapes.cache(coded, perms, "iso"))
    labels = opaque("star4").labels
    every = mappings.enumerate_mappings(codes, perms, labels, False).withColumn("kept", F.lit(0))
    kept = mappings.enumerate_mappings(codes, perms, labels, True).withColumn("kept", F.lit(1))
    both = every.unionByName(kept).agg(F.count_if(F.col("kept") == 0).alias("mappings"), F.sum("kept").alias("kept"))
    return both.withColumn("pct", F.round(100.0 * (1 - F.col("kept") / F.col("mappings")), 6))


def count_p(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (2, 3, 4, 5)) -> DataFrame:
    out = None
    for m in sizes:
        one = privacy.count_P(spark, tuple(range(m)), 0, 2).select(F.lit(m).alias("m"), "n")
        every = privacy.structures(spark, tuple(range(m))).agg(F.count("*").alias("connected"))
        one = one.join(every).select("m", "connected", "n")
        out = one if out is None else out.unionByName(one)
    return out


def _count_p_sql(sizes: tuple[int, ...] = (2, 3, 4, 5)) -> str:
    parts = []
    for m in sizes:
        pairs = slots.pairs(m)
        rows = ", ".join(f"({b}, {i}, {j}), ({b}, {j}, {i})" for b, (i, j) in enumerate(pairs))
        parts.append(f"""select {m} as m, count(*) as connected, count(*) filter (where least_h = 2 and h0 = 2) as n from (
            select mask, min(h) filter (where h >= 2) as least_h, max(h) filter (where r = 0) as h0 from (
                select mask, r, max(n) as h, count(*) as reached from (select mask, r, v, min(n) as n from walk{m} group by all) group by mask, r)
            group by mask having min(reached) = {m})""")
        walk = f"""pair{m}(b, i, j) as (values {rows}),
walk{m} as (select mask, r, r as v, 0 as n from range(0, {1 << len(pairs)}) a(mask), range(0, {m}) b(r)
    union select w.mask, w.r, p.j, w.n + 1 from walk{m} w join pair{m} p on p.i = w.v and ((w.mask >> p.b) & 1) = 1 where w.n < {m - 1})"""
        parts[-1] = (walk, parts[-1])
    return "with recursive " + ",\n".join(w for w, _ in parts) + "\n" + " union all ".join(s for _, s in parts)


def count_p_repeated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Structures on repeated labels, each counted and counted up to isomorphism."""
    rows = [privacy.count_P(spark, REPEATED, 1, 2, iso).select(F.lit(iso).alias("iso"), "n") for iso in (False, True)]
    return rows[0].unionByName(rows[1])


def _count_p_repeated_sql() -> str:
    m = len(REPEATED)
    fits = [mask for mask in range(1 << len(slots.pairs(m))) if slots.connected(m, mask)]
    pairs = ", ".join(f"({b}, {i}, {j}), ({b}, {j}, {i})" for b, (i, j) in enumerate(slots.pairs(m)))
    least = ", ".join(permuted_sql(m, perm, "mask") for perm in slots.permutations(REPEATED))
    roots = ", ".join(str(i) for i, x in enumerate(REPEATED) if x == 1)
    return f"""with recursive pair(b, i, j) as (values {pairs}), conn(mask) as (values {", ".join(f"({x})" for x in fits)}),
walk as (select mask, r, r as v, 0 as n from conn, range(0, {m}) b(r) union select w.mask, w.r, p.j, w.n + 1 from walk w join pair p on p.i = w.v and ((w.mask >> p.b) & 1) = 1 where w.n < {m - 1}),
high as (select mask, r, max(n) as h from (select mask, r, v, min(n) as n from walk group by all) group by mask, r),
fit as (select mask from high group by mask having min(h) filter (where h >= 2) = 2 and bool_or(r in ({roots}) and h = 2))
select false as iso, count(*) as n from fit union all select true, count(distinct least({least})) from fit"""


def cross_perms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every shape with every label-preserving permutation."""
    coded, perms = _coded(spark, sf_dir, "paw_same")
    return shapes.cache(coded, perms, "iso").crossJoin(F.broadcast(perms.select("perm_id")))


def first_hit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(qid, answer) where the server stops at the first batch of anchors with a hit."""
    g, key, rows = graph(spark, sf_dir), keygen(2048, 32, 32), []
    hist = histogram(g)
    for name in ("paw_same", "paw"):
        q = workloads.pattern(name)
        eq = client.package(q, key, client.choose_root(q, hist), scheme="B", qid=name)
        r = engine.run(g, eq, read=lambda m: reader.verdict(m, key), match_shipped=lambda v, e, q=q: reader.match_shipped(v, e, q), stop="first_hit", batches=3)
        rows.append((name, bool(r.hit), r.hit or r.batches == 3))
    return spark.createDataFrame(rows, "qid string, answer boolean, all_batches_unless_hit boolean")


def indistinguishable(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(what, same): two queries of the same labels and root but other edges, run with fresh
    ciphertexts. All that the server computes is the same, message by message of the same
    length; only the ciphertexts differ, as they do for one query sent twice."""
    g, key = graph(spark, sf_dir), keygen(1024, 32, 32)
    root = client.Root(*ROOTS["paw_same"], 0)
    a = workloads.pattern("paw_same")
    b = client.QueryGraph.of(a.labels, [(0, 1), (1, 2), (1, 3)])
    runs = [engine.stages(g, client.package(q, key, root, "B", qid="q")) for q in (a, b, a)]
    seen = [{
        "balls": {tuple(r) for r in run.pruned.vertices.select("s", "v").collect()},
        "sets": {tuple(m["v"] for m in r["members"]) for r in run.sets.collect()},
        "shapes": {r["code"] for r in run.shapes.collect()},
        "messages": {(r["msg_id"], len(r["value"]), r["factors"], r["packed"]) for r in run.messages.collect()},
        "ciphertexts": {bytes(r["value"]) for r in run.messages.collect()},
    } for run in runs]
    rows = [(f"{what}, {kind}", seen[0][what] == other[what]) for kind, other in (("other edges", seen[1]), ("sent twice", seen[2])) for what in seen[0]]
    return spark.createDataFrame(rows, "what string, same boolean")


def count_s(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, perms = _coded(spark, sf_dir, "star4")
    eq = opaque("star4")
    return privacy.count_S(spark, shapes.cache(coded, perms, "iso"), eq.labels, eq.root_label, eq.height)


def _count_s_sql() -> str:
    eq = opaque("star4")
    m = eq.m
    fits = []
    for mask in range(1 << len(slots.pairs(m))):
        if slots.connected(m, mask):
            h = client.QueryGraph.of(eq.labels, slots.edges_of(m, mask)).heights()
            least = min((x for x in h if x >= 2), default=0)
            if least == eq.height and any(h[i] == least and eq.labels[i] == eq.root_label for i in range(m)):
                fits.append(mask)
    return f"{_mapped_with('star4', False)} select count(*) as n from (values {', '.join(f'({x})' for x in fits)}) w(mask) where exists (select 1 from mapped where mapped_mask & w.mask = w.mask)"


def metric_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measures of grown queries, with subtotals."""
    g, rows = graph(spark, sf_dir), None
    for kind in ("bfs", "dfs"):
        one = metrics.measures(spark, "copart", kind, g, workloads.grow(g, kind, 3, 2), keygen(2048, 32, 32))
        rows = one if rows is None else rows.unionByName(one)
    return metrics.report(rows)


def grown_members(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir)
        return workloads.grow_members(g, kind, 5, 20).select("qid", F.concat_ws(",", F.transform("members", lambda v: v.cast("string"))).alias("members"))

    return run


def view_query(name: str) -> tuple[Query, str]:
    return (lambda spark, d: VIEWS[name](spark, d).select(F.col("a").alias("src"), F.col("b").alias("dst"))), f"select a::bigint as src, b::bigint as dst from ({VIEW_SQL[name]})"


def stats_query(name: str) -> tuple[Query, str]:
    return (lambda spark, d: graph(spark, d, name).stats()), f"with {graph_sql(name)} select count(*) as vertices, (sum(degree) / 2)::bigint as edges, avg(degree) as avg_degree, max(degree)::int as max_degree, count(distinct degree) as labels from d"


def both() -> dict[str, tuple[Query, str | None]]:
    """Name to query and SQL; None where SQL has no form for it."""
    out: dict[str, tuple[Query, str | None]] = {}
    for name in VIEWS:
        out[f"view_{name}_edges"] = view_query(name)
        out[f"stats_{name}"] = stats_query(name)
    for name in ("copart", "codoc", "trade"):
        out[f"label_hist_{name}"] = (lambda spark, d, n=name: graph(spark, d, n).label_histogram()), f"with {graph_sql(name)} select degree as label, count(*) as n from d group by degree"
    out["root_choice"] = root_choice, _root_sql()
    for scheme in "AB":
        out[f"encoding_{scheme}"] = encoding(scheme), _encoding_sql(scheme)
    for view, name in (("copart", "star4"), ("codoc", "star4"), ("knn", "paw_same")):
        out[f"ball_vertices_{view}"] = (lambda spark, d, n=name, v=view: candidates.balls(graph(spark, d, v), opaque(n)).vertices), f"with {ball_sql(name, view)} select s, v, label, hop from bv"
    out["ball_edges_copart"] = (lambda spark, d: candidates.balls(graph(spark, d), opaque("star4")).edges), f"with {ball_sql('star4')} select * from be"
    need = " ".join(f"when {x} then {n}" for x, n in opaque("star4").quota.items())
    out["ball_quota_copart"] = (
        (lambda spark, d: candidates.quota_counts(candidates.reach(graph(spark, d), opaque("star4")), opaque("star4"))),
        f"with {ball_sql('star4')} select s, d.degree as label, count(*) as n, case d.degree {need} end as need, count(*) >= case d.degree {need} end as ok from reached join d on d.id = v group by s, d.degree",
    )
    out["ball_strip_copart"] = (lambda spark, d: candidates.balls(graph(spark, d), opaque("star4"), "strip").vertices), f"with {ball_sql('star4')} select r.s, r.v, d.degree as label, r.hop from reached r join d on d.id = r.v join (select s, d.degree as label from reached join d on d.id = v group by all having count(*) >= case d.degree {need} end) k on k.s = r.s and k.label = d.degree"
    out["ball_bound"] = ball_bound, _bound_sql()
    out["overflow_split"] = overflow_split, f"select s, bound > 4 as ship from ({_bound_sql()})"
    out["dominance_pairs"] = (lambda spark, d: dominance.pairs(_balls(spark, d))), f"with {ball_sql('star4')}, {PAIR_SQL} select * from dp"
    out["dominance_prune_count"] = (lambda spark, d: dominance.prune(_balls(spark, d), opaque("star4")).vertices.select("s", "v")), f"with {ball_sql('star4')}, {gone_sql('star4')} select s, v from bv where (s, v) not in (select (s, v) from gone)"
    out["dominance_prune_chains"] = (lambda spark, d: dominance.prune(_balls(spark, d), opaque("star4"), "chains").vertices.groupBy("s").agg(F.count("*").alias("kept"))), None
    for m, name in ((3, "triangle"), (4, "star4"), (5, "path5")):
        if name in ROOTS:
            out[f"matchings_m{m}"] = (lambda spark, d, n=name: _sets(spark, d, n).select("s", _text())), f"with {ball_sql(name)}, {sets_sql(name)} select s, members from sets"
    out["matching_masks"] = (lambda spark, d: _sets(spark, d, "paw_same").select(_text(), "edge_mask")), f"with {ball_sql('paw_same')}, {sets_sql('paw_same')} select members, edge_mask from sets"
    out["shape_codes"] = (lambda spark, d: _coded(spark, d, "paw_same")[0].select(_text(), "edge_mask", "code")), f"with {ball_sql('paw_same')}, {sets_sql('paw_same')}, {codes_sql('paw_same')} select members, edge_mask, code from coded"
    out["cache_iso"] = (lambda spark, d: shapes.cache(*_coded(spark, d, "paw_same"), "iso")), f"with {ball_sql('paw_same')}, {sets_sql('paw_same')}, {codes_sql('paw_same')} select distinct code from coded"
    inside = " or ".join(f"({permuted_sql(4, perm, 'x.code')} & y.code) = {permuted_sql(4, perm, 'x.code')}" for perm in slots.permutations(opaque("paw_same").labels))
    out["cache_maximal"] = (lambda spark, d: shapes.cache(*_coded(spark, d, "paw_same"), "sub", 5, 4, "maximal")), f"with {ball_sql('paw_same')}, {sets_sql('paw_same')}, {codes_sql('paw_same')}, once as (select distinct code from coded) select code from once x where not exists (select 1 from once y where y.code <> x.code and ({inside}))"

    def sequential(spark: SparkSession, d: str) -> DataFrame:
        perms = shapes.permutation_table(spark, opaque("paw_same").labels)
        sets = engine.cut_lineage(matchings.enumerate_sets(_balls(spark, d, "paw_same"), opaque("paw_same"), "degree"))
        return shapes.cache(shapes.perm_code(sets, perms), perms, "sub", 5, 4, "sequential")

    out["cache_sequential"] = sequential, None
    out["shape_dfs_codes"] = (lambda spark, d: _sets(spark, d, "paw_same").select("edge_mask").distinct().select("edge_mask", shapes.dfs_code_column(opaque("paw_same").labels)("edge_mask").alias("dfs_code"))), None
    kappa = " union all ".join(f"select '{n}' as qid, {slots.permutation_count(q.labels)}::bigint as n" for n, q in workloads.patterns().items())
    out["permutations"] = (lambda spark, d: _permutation_counts(spark)), kappa
    for key, twins in (("mappings_all", False), ("mappings_twins", True)):
        out[key] = (lambda spark, d, t=twins: _mapped(spark, d, "paw_same", t).groupBy("code", "mapped_mask").agg(F.count("*").alias("n"))), f"{_mapped_with('paw_same', twins)} select code, mapped_mask, count(*) as n from mapped group by all"
    out["violations"] = violations, f"{_mapped_with('star4', False)} select code, perm_id, {_violation('star4')}::bigint as n from mapped"
    out["algebra_A_r1"] = algebra("A"), f"{_mapped_with('star4', False)} select code, product({_violation('star4')})::bigint % {SMALL_MODULUS} as value from mapped group by code"
    out["algebra_B_r1"] = algebra("B"), f"{_mapped_with('star4', False)} select code, (count(*) filter (where {_violation('star4')} = 0)) % {SMALL_MODULUS} as value from mapped group by code"
    out["verdict_A"] = (lambda spark, d: verdicts(spark, d, ("path3", "paw_same"), "A")), verdict_sql(("path3", "paw_same"), ("A", "A"))
    out["verdict_B"] = (lambda spark, d: verdicts(spark, d, ("triangle", "k4", "star4"), "B")), verdict_sql(("triangle", "k4", "star4"), ("B",) * 3)
    out["verdict_mixed_c"] = (lambda spark, d: verdicts(spark, d, ("path3", "path4"), None, c=3)), verdict_sql(("path3", "path4"), ("B", "A"))
    out["negative_verdict"] = (lambda spark, d: verdicts(spark, d, ("paw", "cycle4"), "B")), verdict_sql(("paw", "cycle4"), ("B", "B"))
    out["verdict_ablations"] = (lambda spark, d: verdicts(spark, d, ("paw_same",), "B", sw=engine.Switches(dominance=None, cache="off", use_twins=False))), verdict_sql(("paw_same",), ("B",))
    n = f"{_mapped_with('star4', True)}, c as (select count(*) as mappings from mapped)"
    out["message_counts"] = message_counts, f"{n} select s as scheme, mappings, ceil(mappings / m)::bigint as messages, ceil(mappings / m)::bigint * 256 as bytes from c, (values ('A', 10), ('B', 100)) t(s, m)"
    out["message_sweep"] = message_sweep, f"{n} select t.pack::int as pack, ceil(mappings / t.pack)::bigint as messages, ceil(mappings / t.pack)::bigint * 256 as bytes from c, range(10, 101, 10) t(pack)"
    names = tuple(workloads.PATTERNS)
    exact_sql = f"with {graph_sql()} " + " union all ".join(match_sql(x, f"'{x}' as qid, count(*) as mappings") for x in names)
    out["exact_join"] = (lambda spark, d: _mapping_counts(spark, d, names, exact.join_plan)), exact_sql
    few = ("triangle", "star4", "paw_same")
    out["exact_refine"] = (lambda spark, d: _mapping_counts(spark, d, few, exact.refine_then_join)), f"with {graph_sql()} " + " union all ".join(match_sql(x, f"'{x}' as qid, count(*) as mappings") for x in few)
    labels = workloads.pattern("star4").labels
    space = " * ".join(f"((select count(*) from d where degree = {x}) - {labels[:k].count(x)})" for k, x in enumerate(labels))
    out["naive_space"] = naive_space, f"with {graph_sql()} select ({space})::bigint as n"
    out["nc_pct"] = nc_pct, f"with {ball_sql('star4')}, {gone_sql('star4')}, g as (select s, count(*) as gone from gone group by s), b as (select s, count(*) as n from bv group by s) select count(*) as balls, round(avg(100.0::double * coalesce(gone, 0) / n), 6) as pct from b left join g on g.s = b.s"
    out["cache_pct"] = cache_pct, f"with {ball_sql('star4')}, {sets_sql('star4')}, {codes_sql('star4')} select count(*) as sets, count(distinct code) as shapes, round(100.0::double * (1 - count(distinct code) / count(*)), 6) as pct from coded"
    out["nec_pct"] = nec_pct, f"{_mapped_with('star4', True)}, c as (select (select count(*) from (select distinct code from coded)) * {slots.permutation_count(opaque('star4').labels)} as mappings, (select count(*) from mapped) as kept) select mappings, kept, round(100.0::double * (1 - kept / mappings), 6) as pct from c"
    out["count_P"] = count_p, _count_p_sql()
    out["count_S"] = count_s, _count_s_sql()
    out["count_P_m6"] = (lambda spark, d: count_p(spark, d, (6,))), _count_p_sql((6,))
    out["count_P_repeated"] = count_p_repeated, _count_p_repeated_sql()
    out["op_join_cross_perms"] = cross_perms, f"{_mapped_with('paw_same', False)} select code, perm_id from mapped"
    iso = f"with {ball_sql('paw_same')}, {sets_sql('paw_same')}, {codes_sql('paw_same')}"
    out["cache_sub"] = (lambda spark, d: shapes.cache(*_coded(spark, d, "paw_same"), "sub", 3, 4, "maximal")), f"{iso} select distinct code from coded"  # idle: four vertices, delta 3
    out["cache_dfs_key"] = (lambda spark, d: shapes.cache_by_dfs(_coded(spark, d, "paw_same")[0], opaque("paw_same").labels).select("code")), f"{iso} select distinct code from coded"
    out["cache_hashes"] = (lambda spark, d: shapes.stored_codes(shapes.cache(*_coded(spark, d, "paw_same"), "iso"))), f"{iso} select distinct sha256(code::varchar) as key from coded"
    out["verdict_first_hit"] = first_hit, f"select *, true as all_batches_unless_hit from ({verdict_sql(('paw_same', 'paw'), ('B', 'B')).replace(' as scheme', ' as _scheme')}) x".replace("select *, true", "select qid, answer, true")
    rows = ", ".join(f"('{what}, {kind}', {str(what != 'ciphertexts').lower()})" for kind in ("other edges", "sent twice") for what in ("balls", "sets", "shapes", "messages", "ciphertexts"))
    out["indistinguishable"] = indistinguishable, f"select * from (values {rows}) t(what, same)"
    out["naive_rows"] = (lambda spark, d: exact.enumerate_all(graph(spark, d), (6, 4))), f"with {graph_sql()} select x.id as u0, y.id as u1 from d x, d y where x.degree = 6 and y.degree = 4"
    bound_rows = [("A", 10), ("B", 100)]
    out["error_bounds"] = (lambda spark, d: spark.createDataFrame([(s, m, *bounds.error_bound(s, (1 << 32) - 5, m)) for s, m in bound_rows], "scheme string, pack int, false_pos double, false_neg double").select("scheme", "pack", F.round(F.col("false_pos") * 1e12).cast("long").alias("false_pos_e12"), F.round(F.col("false_neg") * 1e12).cast("long").alias("false_neg_e12"))), "select 'A' as scheme, 10 as pack, round(10 / 4294967291.0 * 1e12)::bigint as false_pos_e12, 0::bigint as false_neg_e12 union all select 'B', 100, 0, round(1 / 4294967291.0 * 1e12)::bigint"
    out["metric_cube"] = metric_report, None
    for kind, sign in (("bfs", ""), ("dfs", "-")):
        steps = ["g1 as (select id as q, [id] as mem from (select id from d order by md5('42|' || id), id limit 20))"]
        steps += [f"g{k} as (select q, list_append(mem, dst) as mem from (select x.q, x.mem, e.dst, row_number() over (partition by x.q order by {sign}x.pos, md5('42|' || x.q || '|' || e.dst)) as k from (select q, mem, unnest(mem) as src, unnest(range(len(mem))) as pos from g{k - 1}) x join e on e.src = x.src where not list_contains(x.mem, e.dst)) where k = 1)" for k in range(2, 6)]
        out[f"grown_{kind}"] = grown_members(kind), f"with {graph_sql()}, {', '.join(steps)} select q as qid, array_to_string(mem, ',') as members from g5"
    return out


def _permutation_counts(spark: SparkSession) -> DataFrame:
    out = None
    for n, q in workloads.patterns().items():
        one = shapes.permutation_table(spark, q.in_slots().labels).agg(F.count("*").alias("n")).select(F.lit(n).alias("qid"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def _mapping_counts(spark: SparkSession, sf_dir: str, names: tuple[str, ...], how: Callable) -> DataFrame:
    g, out = graph(spark, sf_dir), None
    for n in names:
        one = how(g, workloads.pattern(n)).agg(F.count("*").alias("mappings")).select(F.lit(n).alias("qid"), "mappings")
        out = one if out is None else out.unionByName(one)
    return out
