"""Heuristics that curves with a guarantee are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.functions.hashing import PolyHash
from hitcurve.operators import curves, reuse
from hitcurve.operators.ordinal import dense_time

KEPT_OF = 1 << 20


def keep(req: DataFrame, rate: float, seed: int = 1) -> DataFrame:
    """Requests of blocks whose hash is below rate: a deterministic sample of blocks."""
    h = F.pmod(PolyHash(2, seed).column(F.col("block")), F.lit(KEPT_OF))
    return req.where(h < int(rate * KEPT_OF))


def sampled_curve(req: DataFrame, rate: float, w: int, p: int, seed: int = 1) -> DataFrame:
    """Distances among sampled blocks only, scaled up by the rate; no guarantee."""
    kept = dense_time(keep(req, rate, seed).withColumnRenamed("t", "__t"), ["__t"], ["stream"]).select("stream", "t", "block")
    d = reuse.distance(kept).withColumn("d", F.ceil(F.col("d") / rate))
    return curves.from_histogram(curves.histogram(d, w, p), curves.request_count(kept), w, p)


def reuse_time_curve(req: DataFrame, w: int, p: int) -> DataFrame:
    """Expected distances from the distribution of reuse times.

    A block requested at time s is still the last of its kind after u steps with the
    share of reuse times above u; a reuse time of T thus spans sum over u < T of that
    share in distinct blocks. First requests count as never reused.
    """
    back = reuse.previous(req)
    times = back.where("r IS NOT NULL").groupBy("stream", (F.col("t") - F.col("r")).alias("T")).agg(F.count(F.lit(1)).alias("k"))
    sizes = curves.request_count(req)
    upto = Window.partitionBy("stream").orderBy("T")
    before = upto.rowsBetween(Window.unboundedPreceding, -1)
    shares = times.join(sizes, "stream").withColumn("shorter", F.coalesce(F.sum("k").over(before), F.lit(0))).withColumn("step", F.col("T") - F.coalesce(F.lag("T").over(upto), F.lit(0)))
    d = shares.withColumn("d", F.sum(F.col("step") * (1 - F.col("shorter") / F.col("m"))).over(upto.rowsBetween(Window.unboundedPreceding, 0)))
    b = F.greatest(F.lit(1), F.least(F.ceil(F.round(F.col("d"), 9) / w), F.lit(p + 1))).cast("int")
    hist = d.groupBy("stream", b.alias("bucket")).agg(F.sum("k").alias("h"))
    return curves.from_histogram(hist, sizes, w, p)


def coarse_time_curve(req: DataFrame, g: int, w: int, p: int) -> DataFrame:
    """A compressed stream: each block once in a time unit of g requests, at its first request there.

    Requests repeated within a unit count as hits of the smallest size; distances are
    those of the shorter stream.
    """
    units = req.groupBy("stream", F.floor((F.col("t") - 1) / g).alias("unit"), "block").agg(F.min("t").alias("__t"), F.count(F.lit(1)).alias("k"))
    repeats = units.groupBy("stream").agg(F.sum(F.col("k") - 1).alias("h")).select("stream", F.lit(1).alias("bucket"), "h")
    short = dense_time(units.select("stream", "block", "__t"), ["__t"], ["stream"]).select("stream", "t", "block")
    hist = curves.histogram(reuse.distance(short), w, p).unionByName(repeats).groupBy("stream", "bucket").agg(F.sum("h").alias("h"))
    return curves.from_histogram(hist, curves.request_count(req), w, p)
