"""Labelled undirected graphs as two DataFrames."""

from __future__ import annotations

import gc
import itertools
import os
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class LabeledGraph:
    """vertices(id, label, degree) and edges(src, dst, src_label, dst_label), each edge in
    both directions. Labels stand on the edges, so label filters reach the scan."""

    vertices: DataFrame
    edges: DataFrame

    def materialized(self) -> LabeledGraph:
        """The same graph with its lineage cut, for many queries over it."""
        return LabeledGraph(cut_lineage(self.vertices), cut_lineage(self.edges))

    def label_histogram(self) -> DataFrame:
        return self.vertices.groupBy("label").agg(F.count("*").alias("n"))

    def stats(self) -> DataFrame:
        """One row: vertices, edges, avg_degree, max_degree, labels."""
        return self.vertices.agg(
            F.count("*").alias("vertices"),
            (F.sum("degree") / 2).cast("long").alias("edges"),
            F.avg("degree").alias("avg_degree"),
            F.max("degree").cast("int").alias("max_degree"),
            F.count_distinct("label").alias("labels"),
        )

    def restricted(self, labels: list[int]) -> DataFrame:
        return self.edges.where(F.col("src_label").isin(labels) & F.col("dst_label").isin(labels))

    def components(self, rounds: int | None = None) -> DataFrame:
        """(id, component): smallest id reachable. Links (u, v), u > v, are moved to ever smaller
        ends by alternating large and small stars until nothing changes, which takes
        few rounds even on long paths; whether anything changed is read off the links' number
        and hash sum. If given, `rounds` are the most to try; running out of them is an error."""
        def mark(df: DataFrame) -> tuple:
            return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

        def least(df: DataFrame) -> DataFrame:
            return df.groupBy("u").agg(F.min("v").alias("m"))

        link = cut_lineage(self.edges.where("src > dst").select(F.col("src").alias("u"), F.col("dst").alias("v")).distinct())
        seen = mark(link)
        for _ in itertools.count() if rounds is None else range(rounds):
            low = least(link).select(F.col("u").alias("v"), "m")
            large = cut_lineage(link.join(low, "v", "left").select("u", F.coalesce("m", "v").alias("v")).distinct())
            low = least(large)
            small = large.join(low, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
            link = cut_lineage(small.unionByName(low.select("u", F.col("m").alias("v"))).distinct())
            if (now := mark(link)) == seen:
                break
            seen = now
        else:
            raise RuntimeError(f"components have not settled in {rounds} rounds")
        found = link.select(F.col("u").alias("id"), F.col("v").alias("component"))
        return self.vertices.select("id").join(found, "id", "left").select("id", F.coalesce("component", "id").alias("component"))

    def largest_component(self) -> LabeledGraph:
        """The component with most vertices, of several the one with the smallest id."""
        of = self.components()
        top = of.groupBy("component").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "component").limit(1)
        keep = of.join(F.broadcast(top), "component", "left_semi").select("id")
        return LabeledGraph(self.vertices.join(keep, "id", "left_semi"), self.edges.join(keep, self.edges.src == keep.id, "left_semi"))


def shared_folder(spark: SparkSession) -> str:
    """The folder the session names for checkpoints, which executors share. Only a session on
    one machine may use its own temporary folder; a cluster without the setting uses the
    warehouse."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if (set_ := spark.sparkContext._jsc.sc().getCheckpointDir()).isDefined():
        return set_.get()
    alone = spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local"
    return "/tmp/checkpoints/blindgraph-core" if alone else spark.conf.get("spark.sql.warehouse.dir")


def cut_lineage(df: DataFrame) -> DataFrame:
    """The table written to the shared folder and read back. Compressed columns take a fraction
    of the disk that a checkpoint's rows take."""
    path = os.path.join(shared_folder(df.sparkSession), f"cut-{uuid.uuid4().hex}")
    df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._cut_at = path
    return out


def release_shuffles(spark: SparkSession) -> None:
    """Shuffle files go when the driver's JVM collects their handles; this asks for it."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def discard(df: DataFrame) -> None:
    """Delete what `cut_lineage` wrote, once nothing reads it any more."""
    if path := getattr(df, "_cut_at", None):
        sc = df.sparkSession.sparkContext
        path = sc._jvm.org.apache.hadoop.fs.Path(path)
        path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def from_edges(pairs: DataFrame, label: str = "degree", attribute: DataFrame | None = None, held: bool = False) -> LabeledGraph:
    """From pairs (a, b): self-loops, nulls and repeats go, both directions come. Labels are
    `degree`, `degree_log2`, or the column label of `attribute`(id, label); degrees are those
    of the whole view. With `held` the graph is materialised, each part from the one before, so
    that the pairs are made once."""
    def hold(df: DataFrame) -> DataFrame:
        if not held:
            return df
        out = cut_lineage(df)
        release_shuffles(df.sparkSession)
        return out

    clean = pairs.where("a is not null and b is not null and a != b").select(F.least("a", "b").cast("long").alias("a"), F.greatest("a", "b").cast("long").alias("b")).distinct()
    clean = hold(clean)
    both = clean.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("e")).select("e.*")
    degree = both.groupBy("src").agg(F.count("*").cast("int").alias("degree")).withColumnRenamed("src", "id")
    if label == "degree":
        vertices = degree.select("id", F.col("degree").alias("label"), "degree")
    elif label == "degree_log2":
        vertices = degree.select("id", F.floor(F.log2(F.col("degree").cast("double"))).cast("int").alias("label"), "degree")
    elif label == "attribute" and attribute is not None:
        vertices = degree.join(attribute.select("id", F.col("label").cast("int").alias("label")), "id").select("id", "label", "degree")
    else:
        raise ValueError(f"label scheme {label!r}")
    vertices = hold(vertices)
    named = vertices.select("id", "label")
    once = clean.join(named.select(F.col("id").alias("a"), F.col("label").alias("a_label")), "a").join(named.select(F.col("id").alias("b"), F.col("label").alias("b_label")), "b")
    ways = [F.struct(F.col(x).alias("src"), F.col(y).alias("dst"), F.col(f"{x}_label").alias("src_label"), F.col(f"{y}_label").alias("dst_label")) for x, y in ("ab", "ba")]
    edges = hold(once.select(F.explode(F.array(*ways)).alias("e")).select("e.*"))
    discard(clean)  # both parts are made from it by now
    return LabeledGraph(vertices, edges)
