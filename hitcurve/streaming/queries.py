"""Streaming queries that run over the events table and end."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hitcurve.functions.config import derive
from hitcurve.operators import approx, curves
from hitcurve.sources import sinks, tables, workloads
from hitcurve.storage import shared_path
from hitcurve.streaming import curve as live

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def drain(df: DataFrame, mode: str) -> DataFrame:
    """Run a streaming query over all there is and return its last result: the table for complete, all rows for append and update."""
    spark, found = df.sparkSession, {}
    out = shared_path(spark, "stream")

    def keep(batch: DataFrame, batch_id: int) -> None:
        path = f"{out}/{batch_id}"
        batch.write.mode("overwrite").parquet(path)
        found[batch_id] = path

    query = df.writeStream.outputMode(mode).option("checkpointLocation", shared_path(spark, "stream-checkpoint")).trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    paths = [found[i] for i in sorted(found)]
    return spark.read.schema(df.schema).parquet(*(paths[-1:] if mode == "complete" else paths))


def _windows(kind: str, size: str, slide: str | None, by: list[str]):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        done = drain(live.windowed(live.prepare(source(spark, sf_dir), "1 hour"), kind, size, slide, by), "complete")
        return done.select(F.unix_micros("slot.start").alias("start_us"), F.unix_micros("slot.end").alias("end_us"), *by, "requests")

    return run


def distinct_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests and approximate distinct users of each hour."""
    done = drain(live.windowed(live.prepare(source(spark, sf_dir), "1 hour"), "tumbling", "1 hour", distinct="user_id"), "complete")
    return done.select(F.unix_micros("slot.start").alias("start_us"), "requests", "blocks")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drain(live.prepare(source(spark, sf_dir), "1 hour", ["event_id"]), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def enriched(spark: SparkSession, sf_dir: str) -> DataFrame:
    dim = tables.table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]).withColumnRenamed("c_custkey", "user_id")
    return drain(live.enrich(source(spark, sf_dir).select("event_id", "user_id"), dim, "user_id"), "append").select("event_id", "c_mktsegment")


def paired(spark: SparkSession, sf_dir: str) -> DataFrame:
    sides = [live.prepare(source(spark, sf_dir), "1 hour") for _ in range(2)]
    return drain(live.pair(*sides, "user_id", 3600), "append")


def reordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests released by a watermark, with counts of late ones."""
    rows = live.prepare(source(spark, sf_dir), "0 seconds").select(F.lit("all").alias("stream"), "event_id", F.col("user_id").alias("block"), "ts")
    return drain(live.reorder(rows), "append").groupBy("late").agg(F.count(F.lit(1)).alias("n"))


def parquet_sink(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "stream-sink")
    df = source(spark, sf_dir).select("event_id", "user_id")
    query = sinks.stream(df, "parquet", "append", shared_path(spark, "stream-checkpoint"), path=path)
    try:
        query.processAllAvailable()
    finally:
        query.stop()
    return spark.read.schema(df.schema).parquet(path)


def memory_sink(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = f"events_{uuid.uuid4().hex[:8]}"
    query = sinks.stream(source(spark, sf_dir).groupBy("event_type").count().withColumnRenamed("count", "n"), "memory", "complete", shared_path(spark, "stream-checkpoint"), name=name)
    try:
        query.processAllAvailable()
    finally:
        query.stop()
    return spark.table(name)


def config(spark: SparkSession, sf_dir: str, p: int = 10):
    n, m = curves.request_count(workloads.build(spark, sf_dir, "S1")).agg(F.max("n"), F.max("m")).first()
    return derive(p, n or 1, m or 1)


def stateful_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The single-pass curve from per-stream state; equals the batch curve."""
    cfg = config(spark, sf_dir)
    rows = source(spark, sf_dir).select(F.lit("all").alias("stream"), F.col("user_id").alias("block"), "ts", "event_id")
    seen = drain(live.curve(rows, cfg, ["ts", "event_id"]), "update")
    last = seen.groupBy("stream").agg(F.max("m").alias("m"))
    return approx.finish(seen.join(last, ["stream", "m"]), last, cfg)


def batch_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The curve from micro-batches in parallel blocks; equals the batch curve."""
    cfg = config(spark, sf_dir)
    rows = source(spark, sf_dir).select(F.lit("all").alias("stream"), F.col("user_id").alias("block"), "ts", "event_id")
    taker = live.BatchCurve(spark, cfg, ["ts", "event_id"], 2000)
    query = rows.writeStream.option("checkpointLocation", shared_path(spark, "stream-checkpoint")).trigger(availableNow=True).foreachBatch(taker).start()
    query.awaitTermination()
    return taker.result()


def curve_matches_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(x, same): the stateful and the batch curve, point by point."""
    a = stateful_curve(spark, sf_dir).select("x", F.col("hits").alias("a"))
    b = approx.curve(workloads.build(spark, sf_dir, "S1"), cfg=config(spark, sf_dir)).select("x", F.col("hits").alias("b"))
    return a.join(b, "x").select("x", (F.abs(F.col("a") - F.col("b")) < 1e-6).alias("same"))


_SLOT = "epoch_us(time_bucket(INTERVAL {size} SECONDS, ts, TIMESTAMP '1970-01-01'))"
_TUMBLING = f"SELECT {_SLOT.format(size=3600)} AS start_us, {_SLOT.format(size=3600)} + 3600000000 AS end_us, event_type, count(*) AS requests FROM events GROUP BY 1, 2, 3"
_SLIDING = f"""SELECT s AS start_us, s + 7200000000 AS end_us, event_type, count(*) AS requests
 FROM (SELECT event_type, {_SLOT.format(size=3600)} - k * 3600000000 AS s FROM events, (VALUES (0), (1)) v(k)) GROUP BY 1, 2, 3"""
_SESSION = """WITH e AS (SELECT user_id, epoch_us(ts) AS us FROM events), c AS (SELECT *, CASE WHEN us - lag(us) OVER w < 3600000000 THEN 0 ELSE 1 END AS new FROM e WINDOW w AS (PARTITION BY user_id ORDER BY us)),
 s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS k FROM c) SELECT min(us) AS start_us, max(us) + 3600000000 AS end_us, user_id, count(*) AS requests FROM s GROUP BY user_id, k"""

ALL = {
    "tumbling": (_windows("tumbling", "1 hour", None, ["event_type"]), _TUMBLING),
    "sliding": (_windows("sliding", "2 hours", "1 hour", ["event_type"]), _SLIDING),
    "session": (_windows("session", "1 hour", None, ["user_id"]), _SESSION),
    "dedup": (dedup, "SELECT event_type, count(*) AS n FROM events GROUP BY event_type"),
    "enrich": (enriched, "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey"),
    "pair": (paired, "SELECT a.user_id, a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 3600 SECONDS"),
    "parquet_sink": (parquet_sink, "SELECT event_id, user_id FROM events"),
    "memory_sink": (memory_sink, "SELECT event_type, count(*) AS n FROM events GROUP BY event_type"),
    "distinct": (distinct_blocks, None),
    "reorder": (reordered, "SELECT false AS late, count(*) AS n FROM events WHERE ts <= (SELECT date_trunc('milliseconds', max(ts)) FROM events)"),
    "curve_stateful": (stateful_curve, None),
    "curve_batches": (batch_curve, None),
}
