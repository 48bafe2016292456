"""Histograms of distances and hit-rate curves."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def bucket(d: Column, w: int) -> Column:
    return F.ceil(d / F.lit(w)).cast("int")


def request_count(req: DataFrame) -> DataFrame:
    """(stream, m, n): requests and distinct blocks of each stream."""
    return req.groupBy("stream", "block").agg(F.count(F.lit(1)).alias("k")).groupBy("stream").agg(F.sum("k").alias("m"), F.count(F.lit(1)).alias("n"))


def histogram(req_d: DataFrame, w: int, p: int | None = None) -> DataFrame:
    """(stream, bucket, h): requests with (bucket-1)w < d <= bucket w; with p, larger ones are in bucket p + 1."""
    b = bucket(F.col("d"), w)
    if p is not None:
        b = F.least(b, F.lit(p + 1))
    return req_d.where("d IS NOT NULL").groupBy("stream", b.alias("bucket")).agg(F.count(F.lit(1)).alias("h"))


def grid(streams: DataFrame, p: int) -> DataFrame:
    """streams x 1..p: a handful of points for each stream."""
    points = streams.sparkSession.range(1, p + 1).select(F.col("id").cast("int").alias("x"))
    return streams.crossJoin(F.broadcast(points))


def from_histogram(hist: DataFrame, sizes: DataFrame, w: int, p: int) -> DataFrame:
    """(stream, x, cache_size, hits, hit_rate, m) at p points: prefix sums over m.

    Bucket 0 (mass of an empty suffix) counts at every point, buckets above p at none.
    """
    first = hist.where("bucket <= 0").groupBy("stream").agg(F.sum("h").alias("zero"))
    points = grid(sizes.select("stream", "m"), p).join(hist.select("stream", F.col("bucket").alias("x"), "h"), ["stream", "x"], "left").join(first, "stream", "left")
    upto = Window.partitionBy("stream").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    hits = (F.sum(F.coalesce("h", F.lit(0))).over(upto) + F.coalesce("zero", F.lit(0))).cast("double")
    return points.select("stream", "x", (F.col("x").cast("long") * w).alias("cache_size"), hits.alias("hits"), (hits / F.col("m")).alias("hit_rate"), "m")


def hit_rate(req_d: DataFrame, k: int) -> DataFrame:
    """(stream, hit_rate) at one cache size."""
    return req_d.groupBy("stream").agg(F.avg(F.coalesce((F.col("d") <= k).cast("double"), F.lit(0.0))).alias("hit_rate"))


def miss_rate(curve: DataFrame) -> DataFrame:
    return curve.withColumn("miss_rate", 1 - F.col("hit_rate"))


def cold_share(req_d: DataFrame) -> DataFrame:
    return req_d.groupBy("stream").agg(F.avg(F.col("r").isNull().cast("double")).alias("cold_share"))


def at(curve: DataFrame, sizes: list[int]) -> DataFrame:
    """(stream, k, hit_rate): the step curve at any cache sizes, by carrying the last point at or below each."""
    asked = curve.sparkSession.createDataFrame([(int(k),) for k in sizes], "cache_size long")
    queries = curve.select("stream").distinct().crossJoin(F.broadcast(asked)).select("stream", "cache_size", F.lit(None).cast("double").alias("hit_rate"), F.lit(1).alias("asked"))
    known = curve.select("stream", "cache_size", "hit_rate", F.lit(0).alias("asked"))
    upto = Window.partitionBy("stream").orderBy("cache_size", "asked").rowsBetween(Window.unboundedPreceding, 0)
    filled = known.unionByName(queries).withColumn("rate", F.last("hit_rate", ignorenulls=True).over(upto))
    return filled.where("asked = 1").select("stream", F.col("cache_size").alias("k"), F.coalesce("rate", F.lit(0.0)).alias("hit_rate"))


def wide(curve: DataFrame, p: int) -> DataFrame:
    """One row for each stream, a column for each point."""
    return curve.groupBy("stream").pivot("x", list(range(1, p + 1))).agg(F.first("hits")).select("stream", *[F.col(str(x)).alias(f"x{x}") for x in range(1, p + 1)])


def long(pivoted: DataFrame, p: int) -> DataFrame:
    names = [f"x{x}" for x in range(1, p + 1)]
    return pivoted.unpivot("stream", names, "point", "hits").select("stream", F.regexp_extract("point", "x(\\d+)", 1).cast("int").alias("x"), "hits")


def as_array(hist: DataFrame, p: int) -> DataFrame:
    """(stream, h): the histogram as an array of p counts."""
    pairs = hist.where(f"bucket BETWEEN 1 AND {p}").groupBy("stream").agg(F.map_from_entries(F.collect_list(F.struct("bucket", "h"))).alias("m"))
    return pairs.select("stream", F.transform(F.sequence(F.lit(1), F.lit(p)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0))).alias("h"))


def as_map(hist: DataFrame) -> DataFrame:
    return hist.groupBy("stream").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("bucket", "h")))).alias("h"))


def running(arrays: DataFrame) -> DataFrame:
    """(stream, hits): prefix sums of the array form."""
    step = lambda acc, v: F.concat(acc, F.array(F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0)).cast("long") + v))
    return arrays.select("stream", F.aggregate("h", F.array().cast("array<long>"), step).alias("hits"))
