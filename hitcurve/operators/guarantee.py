"""Accuracy of approximate curves against exact ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def compare(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """(stream, x, c, c_before, c_hat): both curves side by side, missing points null."""
    a = exact.select("stream", "x", F.col("hit_rate").alias("c"))
    a = a.withColumn("c_before", F.coalesce(F.lag("c").over(Window.partitionBy("stream").orderBy("x")), F.lit(0.0)))
    return a.join(approx.select("stream", "x", F.col("hit_rate").alias("c_hat")), ["stream", "x"], "full")


def band(exact: DataFrame, approx: DataFrame, eps: float = 0.0) -> DataFrame:
    """(stream, x, lo, c_hat, hi, ok): one point of horizontal error and eps of vertical error around the exact curve."""
    both = compare(exact, approx)
    lo, hi = F.col("c_before") - eps, F.col("c") + eps
    slack = 1e-9
    return both.select("stream", "x", lo.alias("lo"), "c_hat", hi.alias("hi"), ((F.col("c_hat") >= lo - slack) & (F.col("c_hat") <= hi + slack)).alias("ok"))


def required_eps(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """(stream, over, under, required_eps): the least eps whose band holds at every point."""
    both = compare(exact, approx).groupBy("stream").agg(F.max(F.col("c_hat") - F.col("c")).alias("over"), F.max(F.col("c_before") - F.col("c_hat")).alias("under"))
    return both.withColumn("required_eps", F.greatest(F.lit(0.0), "over", "under"))


def vertical(exact: DataFrame, approx: DataFrame) -> DataFrame:
    gap = F.abs(F.col("c_hat") - F.col("c"))
    return compare(exact, approx).groupBy("stream").agg(F.max(gap).alias("largest"), F.avg(gap).alias("mean"), F.sqrt(F.avg(gap * gap)).alias("rms"))


def horizontal(exact: DataFrame, approx: DataFrame, slack: float = 1e-9) -> DataFrame:
    """(stream, shift): points by which the approximate curve must move to lie within the exact one's values.

    For each point, the nearest exact point range [x', x'+1] whose rates enclose the
    estimate; the largest distance over points.
    """
    e = exact.select("stream", F.col("x").alias("ex"), F.col("hit_rate").alias("c"))
    below = e.withColumn("c_next", F.lead("c").over(Window.partitionBy("stream").orderBy("ex")))
    zero = exact.groupBy("stream").agg(F.min_by("hit_rate", "x").alias("c_next")).select("stream", F.lit(0).alias("ex"), F.lit(0.0).alias("c"), "c_next")
    steps = below.unionByName(zero)
    inside = (F.col("c_hat") >= F.col("c") - slack) & (F.col("c_next").isNull() | (F.col("c_hat") <= F.col("c_next") + slack))
    moves = approx.select("stream", "x", F.col("hit_rate").alias("c_hat")).join(F.broadcast(steps), "stream").where(inside)
    shift = F.when((F.col("x") >= F.col("ex")) & (F.col("x") <= F.col("ex") + 1), F.lit(0)).otherwise(F.least(F.abs(F.col("x") - F.col("ex")), F.abs(F.col("x") - F.col("ex") - 1)))
    return moves.groupBy("stream", "x").agg(F.min(shift).alias("shift")).groupBy("stream").agg(F.max("shift").alias("shift"))


def f0_ratio(exact_counts: DataFrame, estimates: DataFrame, alpha: float) -> DataFrame:
    """(stream, n, low, high, outside): ratios of estimates to exact counts of the same (win, at), and the share outside [1, 1 + alpha]."""
    both = exact_counts.select("stream", "win", "at", F.col("x").alias("truth")).join(estimates.select("stream", "win", "at", "x"), ["stream", "win", "at"]).where("truth > 0")
    ratio = F.col("x") / F.col("truth")
    return both.groupBy("stream").agg(F.count(F.lit(1)).alias("n"), F.min(ratio).alias("low"), F.max(ratio).alias("high"), F.avg(((ratio < 1 - 1e-9) | (ratio > 1 + alpha + 1e-9)).cast("double")).alias("outside"))


def gap_monotone(counts: DataFrame) -> DataFrame:
    """(stream, violations): times at which the gap between neighbouring suffixes grew."""
    older = Window.partitionBy("stream", "at").orderBy("win")
    gaps = counts.withColumn("gap", F.col("x") - F.lead("x").over(older)).where("gap IS NOT NULL")
    grew = gaps.withColumn("before", F.lag("gap").over(Window.partitionBy("stream", "win").orderBy("at")))
    return grew.groupBy("stream").agg(F.sum((F.coalesce(F.col("gap") > F.col("before"), F.lit(False))).cast("long")).alias("violations"))
