"""Queries and DuckDB SQL of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import importance, licences, mixing, onebit, pieces, pivots, ppm, secrets, sentencepiece_codec, simhash, token_count
from .shared import table


def op1_onebit_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return onebit.search(table(spark, sf_dir, "embeddings"), F.col("id") % 50 == 0, k=5).drop("reranked")


def op2_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_count.count_tokens(table(spark, sf_dir, "documents"), pieces.load())


def op3_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(table(spark, sf_dir, "documents")).drop("found")


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"), radius=3, words=3)


def op5_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece_codec.encode_documents(table(spark, sf_dir, "documents"), pieces.load())


def op6_poisson_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"), power=0.5, size=1.0)


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.find(table(spark, sf_dir, "documents"), rate=0.05))


def op8_pivot_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pivots.near_duplicates(table(spark, sf_dir, "embeddings"), least=0.9)


def op9_importance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents that the sample keeps."""
    return importance.resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")).where("kept")


def op10_ppm_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return ppm.predict(docs, ppm.fit(docs))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_onebit_search, op2_token_count, op3_licences, op4_simhash, op5_sentencepiece, op6_poisson_mix, op7_secrets, op8_pivot_dedup, op9_importance, op10_ppm_language)}


#: Vectors that take part, one an id.
_VECTORS = """
    v as (select id, max(vec) as vec from (
            select vec_id as id, embedding::double[] as vec from embeddings where vec_id is not null and embedding is not null) t
          where len(vec) > 0 and len(list_filter(vec, lambda x: x is null or not isfinite(x))) = 0 and len(list_filter(vec, lambda x: x <> 0)) > 0
          group by id)"""

ANN_SQL = f"""
with {_VECTORS},
near as (
    select q.id as query_id, c.id as vec_id, list_cosine_similarity(q.vec, c.vec) as score,
           row_number() over (partition by q.id order by list_cosine_similarity(q.vec, c.vec) desc, c.id) as place
    from v q join v c on q.id % 50 = 0 and c.id <> q.id and len(c.vec) = len(q.vec))
select query_id, place::int as rank, vec_id, score from near where place <= 5
"""

VECTOR_DEDUP_SQL = f"""
with recursive {_VECTORS},
link as (
    select a.id as x, b.id as y from v a join v b on a.id <> b.id and len(a.vec) = len(b.vec)
    where list_cosine_similarity(a.vec, b.vec) >= 0.9),
ids as (select distinct vec_id as id from embeddings where vec_id is not null),
low as (
    select id, id as root from ids
    union
    select l.y as id, low.root from low join link l on l.x = low.id where low.root < l.y),
root as (select id, min(root) as root from low group by id),
deg as (select x, count(*) as n from link group by x)
select r.id as vec_id, coalesce(d.n, 0)::bigint as n_links, r.root as component_id, r.root = r.id as kept
from root r left join deg d on d.x = r.id
"""


MIX_SQL = """
with recursive held as (
    select source, sum(length(coalesce(text, ''))) as chars from documents group by source),
weighed as (select source, chars, pow(chars::double, 0.5) as weight from held),
total as (select sum(chars) as all_chars, sum(weight) as all_weight from weighed),
rate as (
    select source, rate, greatest(1, ceil(rate / 1000))::int as parts, rate / greatest(1, ceil(rate / 1000)) as mean
    from (select source, case when chars > 0 and all_weight > 0 then 1.0 * weight / all_weight * all_chars / chars else 0.0 end as rate from weighed, total) t),
dist as (
    select source, mean, 0 as k, -mean as lg, exp(-mean) as cdf from rate
    union all
    select source, mean, k + 1, lg + ln(mean) - ln((k + 1)::double), cdf + exp(lg + ln(mean) - ln((k + 1)::double))
    from dist where mean > 0 and k < ceil(mean + 10 * sqrt(mean) + 30)),
numbered as (select *, row_number() over () as line from documents),
drawn as (
    select n.line, r.source, (('0x' || substr(md5('17|' || coalesce(n.doc_id::varchar, '') || case when j > 1 then '|' || j::varchar else '' end), 1, 12))::bigint::double + 0.5) / 281474976710656.0 as u
    from (select n.line, n.doc_id, n.source as s from numbered n) n join rate r on r.source is not distinct from n.s, lateral (select unnest(range(1, r.parts + 1)) as j) p),
summed as (
    select line, sum(k) as n from (select line, (select count(*) from dist p where p.source is not distinct from w.source and p.cdf <= w.u) as k from drawn w) t group by line),
counted as (select d.doc_id, d.text, d.lang, d.source, d.n_chars, s.n from numbered d join summed s on s.line = d.line)
select doc_id, text, lang, source, n_chars, c::int as copy, md5('17|' || coalesce(doc_id::varchar, '') || '|' || c::varchar) as place
from (select *, unnest(range(1, n + 1)) as c from counted where n > 0)
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_onebit_search": ANN_SQL, "op6_poisson_mix": MIX_SQL, "op8_pivot_dedup": VECTOR_DEDUP_SQL}
