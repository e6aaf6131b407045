"""Graph views over the given tables: each gives undirected pairs (a, b) of vertex ids.

Ids of several tables are kept apart as key * 8 + kind.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

KINDS = {"order": 0, "part": 1, "supplier": 2, "customer": 3, "nation": 4, "region": 5, "page": 6, "turn": 7}
LINE_LENGTH = 20
LINE_DOCS = (2, 50)
TURN_BITS = 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vertex(key: Column, kind: str) -> Column:
    return (key.cast("long") * 8 + KINDS[kind]).cast("long")


def micros(time: str) -> Column:
    """Microseconds since 1970 as written, whatever the session's time zone."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({time} as timestamp_ntz))")


def returned_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").where("l_returnflag = 'R' and l_linestatus = 'F'")


def copart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts that were returned in one order."""
    lines = returned_lines(spark, sf_dir).select("l_orderkey", "l_partkey").distinct()
    x, y = lines.withColumnRenamed("l_partkey", "a"), lines.withColumnRenamed("l_partkey", "b")
    return x.join(y, "l_orderkey").where("a < b").select("a", "b").distinct()


def codoc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that share a line; a line of more than 50 documents links none, so pairs
    stay within 50 * 49 / 2 a line. `doclines` holds all lines."""
    line = F.explode(F.array_distinct(F.transform(F.split("text", "\n"), lambda x: F.trim(x))))
    lines = table(spark, sf_dir, "documents").select("doc_id", line.alias("line")).where(F.length("line") >= LINE_LENGTH).select("doc_id", F.sha2("line", 256).alias("line"))
    held = lines.groupBy("line").agg(F.count("*").alias("n")).where(F.col("n").between(*LINE_DOCS)).select("line")
    few = lines.join(held, "line", "left_semi")
    x, y = few.withColumnRenamed("doc_id", "a"), few.withColumnRenamed("doc_id", "b")
    return x.join(y, "line").where("a < b").select("a", "b").distinct()


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order-part, part-supplier and order-customer."""
    lines = table(spark, sf_dir, "lineitem").select(vertex(F.col("l_orderkey"), "order").alias("o"), vertex(F.col("l_partkey"), "part").alias("p"), vertex(F.col("l_suppkey"), "supplier").alias("s"))
    orders = table(spark, sf_dir, "orders").select(vertex(F.col("o_orderkey"), "order").alias("a"), vertex(F.col("o_custkey"), "customer").alias("b"))
    return lines.select(F.explode(F.array(F.struct(F.col("o").alias("a"), F.col("p").alias("b")), F.struct(F.col("p").alias("a"), F.col("s").alias("b")))).alias("e")).select("e.*").unionByName(orders).distinct()


def next_in_order(df: DataFrame, order: list[str], value: str, span: Column) -> DataFrame:
    """df with `previous`, the value of the row before in the global order, without a global
    window: rows look back within their span, and each span's first row takes the last value
    of the latest span before. Spans are few (hours), their rows many."""
    w = Window.partitionBy("_span").orderBy(*order)
    rows = df.withColumn("_span", span).withColumn("previous", F.lag(value).over(w)).withColumn("_first", F.row_number().over(w) == 1)
    last = rows.groupBy("_span").agg(F.max_by(value, F.struct(*order)).alias("_last"))
    carried = last.withColumn("_carried", F.lag("_last").over(Window.orderBy("_span"))).select("_span", "_carried")
    return rows.join(carried, "_span").withColumn("previous", F.when(F.col("_first"), F.col("_carried")).otherwise(F.col("previous"))).drop("_span", "_first", "_carried")


def users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users of consecutive purchases."""
    bought = table(spark, sf_dir, "events").where("event_type = 'purchase'").select("event_id", "ts", "user_id")
    rows = next_in_order(bought, ["ts", "event_id"], "user_id", F.date_trunc("day", "ts"))
    return rows.where("previous != user_id").select(F.least("previous", "user_id").alias("a"), F.greatest("previous", "user_id").alias("b")).distinct()


def knn(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 2048) -> DataFrame:
    """Each vector with its k nearest by cosine, exactly: blocks of vectors meet pairwise and
    give k rows a vector each; ties go to the smaller id."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("vec"))
    blocks = max(1, -(-rows.count() // block))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks))
    numbers = F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))
    left = rows.select(own.alias("i"), F.explode(numbers).alias("j"), "vec_id", "vec")
    right = rows.select(F.explode(numbers).alias("i"), own.alias("j"), "vec_id", "vec")

    def meet(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if x.empty or y.empty:
            return pd.DataFrame({"a": [], "b": [], "sim": []}).astype({"a": "int64", "b": "int64", "sim": "float64"})
        u, v = (np.stack(z["vec"].to_numpy()) for z in (x, y))
        u, v = (m / np.linalg.norm(m, axis=1, keepdims=True) for m in (u, v))
        sim = np.round(u @ v.T, 12)
        ids = y["vec_id"].to_numpy()
        sim[x["vec_id"].to_numpy()[:, None] == ids[None, :]] = -np.inf
        order = np.lexsort((np.broadcast_to(ids, sim.shape), -sim), axis=1)[:, :k]
        out = pd.DataFrame({"a": np.repeat(x["vec_id"].to_numpy(), order.shape[1]), "b": ids[order].ravel(), "sim": np.take_along_axis(sim, order, axis=1).ravel()})
        return out[np.isfinite(out["sim"])]

    near = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(meet, "a long, b long, sim double")
    best = near.withColumn("n", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("sim"), "b"))).where(F.col("n") <= k)
    return best.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and the addresses they link to; an address is a number from its MD5."""
    href = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)))
    linked = table(spark, sf_dir, "pages").select("page_id", href.alias("href"))
    number = F.conv(F.substring(F.md5("href"), 1, 13), 16, 10).cast("long")
    return linked.select(vertex(F.col("page_id"), "page").alias("a"), vertex(number, "turn").alias("b")).distinct()


def geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers below nations below regions."""
    parts = [
        table(spark, sf_dir, "customer").select(vertex(F.col("c_custkey"), "customer").alias("a"), vertex(F.col("c_nationkey"), "nation").alias("b")),
        table(spark, sf_dir, "supplier").select(vertex(F.col("s_suppkey"), "supplier").alias("a"), vertex(F.col("s_nationkey"), "nation").alias("b")),
        table(spark, sf_dir, "nation").select(vertex(F.col("n_nationkey"), "nation").alias("a"), vertex(F.col("n_regionkey"), "region").alias("b")),
    ]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).distinct()


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A turn and the next of its conversation, however many it has; ids are
    conversation * 2**20 + turn."""
    rows = table(spark, sf_dir, "conversations").select((F.col("conv_id") * (1 << TURN_BITS) + F.col("turn")).alias("a"), "conv_id", "turn").distinct()
    after = F.lead("a").over(Window.partitionBy("conv_id").orderBy("turn"))
    return rows.select("a", after.alias("b")).where("b is not null").distinct()


def doclines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and the lines they share with others, lines being vertices of their own: two
    documents that share a line are two steps apart, however many share it, where `codoc`
    would need all their pairs. Lines are numbers from their MD5."""
    line = F.explode(F.array_distinct(F.transform(F.split("text", "\n"), lambda x: F.trim(x))))
    lines = table(spark, sf_dir, "documents").select("doc_id", line.alias("line")).where(F.length("line") >= LINE_LENGTH)
    lines = lines.select("doc_id", F.conv(F.substring(F.md5(F.col("line").cast("binary")), 1, 13), 16, 10).cast("long").alias("line"))
    held = lines.groupBy("line").agg(F.count_distinct("doc_id").alias("n")).where("n > 1").select("line")
    return lines.join(held, "line").select((F.col("doc_id") * 2).alias("a"), (F.col("line") * 2 + 1).alias("b")).distinct()


VIEWS = {"copart": copart, "codoc": codoc, "trade": trade, "users": users, "knn": knn, "pages": pages, "geo": geo, "turns": turns, "doclines": doclines}

_FROM_MD5 = "('0x' || substr(md5(href), 1, 13))::bigint"
#: The same definitions for DuckDB: pairs (a, b).
VIEW_SQL = {
    "copart": "select distinct x.l_partkey as a, y.l_partkey as b from lineitem x join lineitem y on x.l_orderkey = y.l_orderkey and x.l_partkey < y.l_partkey where x.l_returnflag = 'R' and x.l_linestatus = 'F' and y.l_returnflag = 'R' and y.l_linestatus = 'F'",
    "codoc": "with l as (select distinct doc_id, trim(unnest(string_split(text, chr(10))), ' ') as line from documents), f as (select line from l where length(line) >= 20 group by line having count(*) between 2 and 50) select distinct x.doc_id as a, y.doc_id as b from l x join l y on x.line = y.line and x.doc_id < y.doc_id where x.line in (select line from f)",
    "trade": "select l_orderkey * 8 as a, l_partkey * 8 + 1 as b from lineitem union select l_partkey * 8 + 1, l_suppkey * 8 + 2 from lineitem union select o_orderkey * 8, o_custkey * 8 + 3 from orders",
    "users": "select distinct least(p, u) as a, greatest(p, u) as b from (select user_id as u, lag(user_id) over (order by ts, event_id) as p from events where event_type = 'purchase') where p <> u",
    "knn": "select distinct least(a, b) as a, greatest(a, b) as b from (select x.vec_id as a, y.vec_id as b, row_number() over (partition by x.vec_id order by round(list_cosine_similarity(x.embedding::double[], y.embedding::double[]), 12) desc, y.vec_id) as n from embeddings x join embeddings y on x.vec_id <> y.vec_id) where n <= 3",
    "pages": f"select distinct page_id * 8 + 6 as a, {_FROM_MD5} * 8 + 7 as b from (select page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as href from pages)",
    "geo": "select c_custkey::bigint * 8 + 3 as a, c_nationkey::bigint * 8 + 4 as b from customer union select s_suppkey::bigint * 8 + 2, s_nationkey::bigint * 8 + 4 from supplier union select n_nationkey::bigint * 8 + 4, n_regionkey::bigint * 8 + 5 from nation",
    "turns": "select * from (select conv_id * 1048576 + turn as a, lead(conv_id * 1048576 + turn) over (partition by conv_id order by turn) as b from (select distinct conv_id, turn from conversations)) where b is not null",
    "doclines": "with l as (select distinct doc_id, ('0x' || substr(md5(line), 1, 13))::bigint as line from (select doc_id, trim(unnest(string_split(text, chr(10))), ' ') as line from documents) where length(line) >= 20) select distinct doc_id * 2 as a, line * 2 + 1 as b from l where line in (select line from l group by line having count(*) > 1)",
}
