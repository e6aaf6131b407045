"""Edge lists in files: readers, and sinks partitioned or bucketed by source vertex."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "a long, b long"


def read(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Pairs (a, b) from parquet, csv or json; a file without the two columns is an error."""
    df = spark.read.parquet(path) if kind == "parquet" else spark.read.schema(SCHEMA).option("header", True).option("mode", "FAILFAST").format(kind).load(path)
    missing = {"a", "b"} - set(df.columns)
    if missing:
        raise ValueError(f"no column {sorted(missing)} in {path}")
    return df.select(F.col("a").cast("long"), F.col("b").cast("long"))


def write(pairs: DataFrame, path: str, kind: str = "parquet") -> None:
    pairs.select("a", "b").write.mode("overwrite").option("header", True).format(kind).save(path)


def write_partitioned(edges: DataFrame, path: str, buckets: int = 16) -> None:
    """Directed edges in one folder a bucket of src, one file each: a join by src then reads
    only the buckets it needs."""
    out = edges.withColumn("bucket", F.pmod(F.xxhash64("src"), F.lit(buckets)).cast("int"))
    out.repartition(buckets, "bucket").sortWithinPartitions("src").write.mode("overwrite").partitionBy("bucket").parquet(path)


def save_bucketed(edges: DataFrame, name: str, buckets: int = 16) -> None:
    """A table bucketed and sorted by src: hop joins on it need no exchange of the edges."""
    edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(name)
