"""Helpers of the training-data operators: tables, stored intermediate results, components."""

from __future__ import annotations

import os
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The cluster's shared folder. Only a session on one machine may lack the setting."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    if spark.sparkContext.master.startswith("local["):
        return "/tmp/checkpoints/blindgraph"
    return spark.conf.get("spark.sql.warehouse.dir")


def stored(df: DataFrame) -> DataFrame:
    """Write once to the shared folder and read back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = os.path.join(shared_folder(spark), f"stage-{uuid.uuid4().hex}")
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete what `stored` wrote, once nothing reads it any more."""
    for t in tables:
        sc = t.sparkSession.sparkContext
        path = sc._jvm.org.apache.hadoop.fs.Path(t._stored_at)
        path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def release_shuffles(spark: SparkSession) -> None:
    """Shuffle files go when the driver's JVM collects their handles, which on a driver with
    little else to do may be long after; this asks for it."""
    spark.sparkContext._jvm.System.gc()


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def connected_components(links: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component): component is the smallest node id reachable. Alternates the
    large-star and small-star steps until the links form stars; each round is a written
    table that replaces the one before, and convergence is read off two numbers (count and
    hash sum of the links). A link is kept as (u, v) with u > v. Minima are grouped by u, the
    larger end, and written before they are joined, so that a star's centre, which is the
    smaller end of many links, is a key only of the plain side of a join, which AQE may split.
    Links may repeat, be reversed or be loops; nulls are dropped; no links, no rows."""
    link = (
        links.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
        .select(F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v"))
        .distinct()
    )

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())

    def least(df: DataFrame) -> DataFrame:
        return stored(df.groupBy("u").agg(F.min("v").alias("m")))

    link = stored(link)
    seen = mark(link)
    while seen[0]:
        low = least(link)
        # large star: the smaller end of a link gives way to its own smallest neighbour
        large = stored(link.join(low.select(F.col("u").alias("v"), "m"), "v", "left").select("u", F.coalesce("m", "v").alias("v")).distinct())
        lower = least(large)
        # small star: the smaller neighbours of a node meet at the smallest
        small = large.join(lower, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        new = stored(small.unionByName(lower.select("u", F.col("m").alias("v"))).distinct())
        now = mark(new)
        discard(link, low, large, lower)
        link = new
        if now == seen:
            break
        seen = now
    return link.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
        link.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )


def spread_labels(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Lower `label`, which gives each row the least row of its class, in place until both
    ends of every pair (i, j) are of one class. Classes made by earlier calls stay whole: only
    roots are hooked, never single rows."""
    while True:
        x, y = label[i], label[j]
        apart = x != y
        if not apart.any():
            return
        i, j, x, y = i[apart], j[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while True:
            up = label[label]
            if (up == label).all():
                break
            label[:] = up
