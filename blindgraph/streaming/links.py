"""User links from a stream of events: windows, watermarks, state, and standing queries.

Streams are file replays with availableNow; each returns its final table. Rows go to a table
in the session's shared folder, and state to a checkpoint beside it.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.views import micros

LATE = "10 minutes"


def _folder(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or ("/tmp/checkpoints/blindgraph-core" if spark.sparkContext.master.startswith("local[") else spark.conf.get("spark.sql.warehouse.dir"))
    return os.path.join(base, f"stream-{uuid.uuid4().hex}")


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    # a folder of part files is read as it stands, a single file by a pattern
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4)
    return stream.parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end of what is there and return the rows. Appended rows go to Parquet with
    exactly-once commits; whole or updated results replace the last batch's table."""
    spark, out = stream.sparkSession, _folder(stream.sparkSession)
    writer = stream.writeStream.option("checkpointLocation", f"{out}/state").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").outputMode("append").option("path", f"{out}/rows").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{out}/rows")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/rows/batch={number}")

    writer.outputMode(mode).foreachBatch(keep).start().awaitTermination()
    rows = spark.read.parquet(f"{out}/rows")
    last = rows.agg(F.max("batch")).first()[0]
    return rows.where(F.col("batch") == last).drop("batch") if mode == "complete" else rows


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events and users by hour."""
    w = source(spark, sf_dir).withWatermark("ts", LATE).groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drain(w, "complete").select(micros("w.start").alias("start"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = source(spark, sf_dir).withWatermark("ts", LATE).groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"), F.max("value").alias("top"))
    return drain(w, "complete").select(micros("w.start").alias("start"), "n", "top")


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's purchases without a gap of an hour."""
    bought = source(spark, sf_dir).where("event_type = 'purchase'").withWatermark("ts", LATE)
    w = bought.groupBy(F.session_window("ts", "1 hour").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drain(w, "complete").select(micros("w.start").alias("start"), "user_id", "n")


def dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    once = source(spark, sf_dir).withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")
    return drain(once)


def watermark_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows by hour, split by whether they lie behind the batch's latest time by more than the
    watermark: what a closed window would refuse, counted instead of lost."""
    out = {}

    def count(batch: DataFrame, number: int) -> None:
        top = batch.agg(F.max("ts")).first()[0]
        bound = max(filter(None, [out.get("bound")]), default=None)
        late = F.lit(False) if bound is None else F.col("ts") < F.lit(bound) - F.expr(f"interval {LATE}")
        batch.select("event_id", late.alias("late")).write.mode("overwrite").parquet(f"{out['path']}/rows/batch={number}")
        out["bound"] = top if bound is None or (top and top > bound) else bound

    out["path"] = _folder(spark)
    source(spark, sf_dir).writeStream.option("checkpointLocation", f"{out['path']}/state").trigger(availableNow=True).foreachBatch(count).start().awaitTermination()
    return spark.read.parquet(f"{out['path']}/rows").groupBy("late").agg(F.count("*").alias("n"))


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with the market segment of the customer of the user's number."""
    side = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return drain(source(spark, sf_dir).join(side, "user_id").select("event_id", "segment"))


def state_last_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each user's latest event, kept as state: (user_id, ts, event_id)."""

    def latest(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = state.get if state.exists else None
        for f in frames:
            top = max(zip(f["us"].tolist(), f["event_id"].tolist(), strict=True))
            best = top if best is None or top > tuple(best) else tuple(best)
        state.update(best)
        yield pd.DataFrame({"user_id": [key[0]], "us": [best[0]], "event_id": [best[1]]})

    rows = source(spark, sf_dir).select("user_id", micros("ts").alias("us"), "event_id")
    kept = rows.groupBy("user_id").applyInPandasWithState(latest, "user_id long, us long, event_id long", "us long, event_id long", "update", GroupStateTimeout.NoTimeout)
    return drain(kept, "update").groupBy("user_id").agg(F.max(F.struct("us", "event_id")).alias("x")).select("user_id", "x.us", "x.event_id")


def standing_query(spark: SparkSession, sf_dir: str, answer: Callable[[DataFrame], bool] | None = None) -> DataFrame:
    """(a, b): consecutive purchases of an hour, in the order of (ts, event_id) over all that
    was read, link their users. A standing query may be asked of the graph so far through
    `answer`; the result is then (batch, hit).

    Purchases are kept as state, a table by hour. Each batch orders anew the hours that it
    has purchases of and replaces their links, so neither the number of files nor the
    batches they fall into matters, and a late purchase parts the two it comes between.
    """
    path = _folder(spark)
    kept, links = "event_id long, user_id long, ts timestamp, hour long", "a long, b long, hour long, batch int"

    def current() -> DataFrame:
        """The links so far: of each hour those of the last batch that wrote it."""
        rows = spark.read.schema(links).parquet(f"{path}/links")
        last = rows.groupBy("hour").agg(F.max("batch").alias("batch"))
        return rows.join(last, ["hour", "batch"]).where("a is not null").select("a", "b").distinct()

    def grow(batch: DataFrame, number: int) -> None:
        bought = batch.where("event_type = 'purchase'").select(F.col("event_id").cast("long"), F.col("user_id").cast("long"), "ts", F.coalesce(F.unix_seconds(F.date_trunc("hour", "ts")), F.lit(-(2**62))).alias("hour"))
        bought.write.mode("overwrite").parquet(f"{path}/bought/batch={number}")
        every = spark.read.schema(kept).parquet(f"{path}/bought")
        here = every.where(F.col("batch") == number).select("hour").distinct()
        order = Window.partitionBy("hour").orderBy("ts", "event_id")
        p = every.join(here, "hour", "left_semi").withColumn("p", F.lag("user_id").over(order))
        apart = F.col("p") != F.col("user_id")
        pairs = p.select(F.when(apart, F.least("p", "user_id")).alias("a"), F.when(apart, F.greatest("p", "user_id")).alias("b"), "hour").distinct()
        pairs.write.mode("overwrite").parquet(f"{path}/links/batch={number}")
        if answer:
            spark.createDataFrame([(number, answer(current()))], "batch int, hit boolean").write.mode("overwrite").parquet(f"{path}/answers/n={number}")

    source(spark, sf_dir).writeStream.option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(grow).start().awaitTermination()
    if answer:
        return spark.read.parquet(f"{path}/answers").select("batch", "hit")
    return current()


def both() -> dict[str, tuple[Callable, str | None]]:
    return {
        "op_stream_tumbling": (tumbling, "select epoch_us(date_trunc('hour', ts)) as start, event_type, count(*) as n from events group by all"),
        "op_stream_sliding": (sliding, "select epoch_us(date_trunc('hour', ts) - k * interval 1 hour) as start, count(*) as n, max(value) as top from events, range(0, 2) r(k) group by 1"),
        "op_stream_session": (session, "with p as (select user_id, ts, lag(ts) over (partition by user_id order by ts) as before from events where event_type = 'purchase'), g as (select *, sum(case when before is null or ts >= before + interval 1 hour then 1 else 0 end) over (partition by user_id order by ts rows unbounded preceding) as k from p) select epoch_us(min(ts)) as start, user_id, count(*) as n from g group by user_id, k"),
        "op_stream_watermark_late": (watermark_late, "select false as late, count(*) as n from events"),
        "op_stream_dedupe": (dedupe, "select event_id, user_id from events"),
        "op_stream_static_join": (static_join, "select event_id, c_mktsegment as segment from events join customer on c_custkey = user_id"),
        "op_stream_state_last_event": (state_last_event, "select user_id, epoch_us(ts) as us, event_id from (select *, row_number() over (partition by user_id order by ts desc, event_id desc) as k from events) where k = 1"),
        "op_stream_standing_query": (standing_query, "select distinct least(p, u) as a, greatest(p, u) as b from (select user_id as u, lag(user_id) over (partition by date_trunc('hour', ts) order by ts, event_id) as p from events where event_type = 'purchase') where p <> u"),
    }
