"""Uses of hit-rate curves."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.operators import curves, exact


def size_for(curve: DataFrame, target: float) -> DataFrame:
    """(stream, cache_size, hit_rate): the smallest reported size that reaches the target; streams that never do are absent."""
    return curve.where(F.col("hit_rate") >= target).groupBy("stream").agg(F.min("cache_size").alias("cache_size"), F.min_by("hit_rate", "cache_size").alias("hit_rate"))


def marginal(curve: DataFrame) -> DataFrame:
    """(stream, x, gain): what each further point of cache adds to the hit rate."""
    before = F.coalesce(F.lag("hit_rate").over(Window.partitionBy("stream").orderBy("x")), F.lit(0.0))
    return curve.select("stream", "x", (F.col("hit_rate") - before).alias("gain"))


def hull(curve: DataFrame) -> DataFrame:
    """(stream, x, hits): the least concave curve above, on which greedy division is optimal."""

    def one(pdf):
        import pandas as pd

        pdf = pdf.sort_values("x")
        points = [(0, 0.0), *zip(pdf["x"].tolist(), pdf["hits"].tolist(), strict=True)]
        top: list = []
        for x, y in points:
            while len(top) > 1 and (top[-1][1] - top[-2][1]) * (x - top[-1][0]) <= (y - top[-1][1]) * (top[-1][0] - top[-2][0]):
                top.pop()
            top.append((x, y))
        out, i = [], 0
        for x, _ in points[1:]:
            while top[i + 1][0] < x:
                i += 1
            (a, ya), (b, yb) = top[i], top[i + 1]
            out.append((pdf["stream"].iloc[0], x, ya + (yb - ya) * (x - a) / (b - a)))
        return pd.DataFrame(out, columns=["stream", "x", "hits"])

    return curve.groupBy("stream").applyInPandas(one, "stream string, x int, hits double")


def partition(curve: DataFrame, budget_points: int) -> DataFrame:
    """(stream, points): cache points given to each stream, by the largest marginal gains in hits of the concave hulls."""
    w = Window.partitionBy("stream").orderBy("x")
    gains = hull(curve).withColumn("gain", F.round(F.col("hits") - F.coalesce(F.lag("hits").over(w), F.lit(0.0)), 6))
    best = gains.orderBy(F.desc("gain"), "stream", "x").limit(budget_points)
    return curve.select("stream").distinct().join(best.groupBy("stream").agg(F.count(F.lit(1)).alias("points")), "stream", "left").select("stream", F.coalesce("points", F.lit(0)).alias("points"))


def partition_exact(curve: DataFrame, budget_points: int) -> tuple[float, dict[str, int]]:
    """(hits, points by stream): the best division by dynamic programming over streams x points; a check of partition()."""
    by: dict[str, list[float]] = {}
    for r in curve.orderBy("stream", "x").select("stream", "hits").collect():
        by.setdefault(r[0], [0.0]).append(r[1])
    best: list = [(0.0, {})] * (budget_points + 1)
    for name, hits in by.items():
        best = [max(((best[b - k][0] + hits[k], best[b - k][1] | {name: k}) for k in range(min(b, len(hits) - 1) + 1)), key=lambda v: v[0]) for b in range(budget_points + 1)]
    return best[budget_points]


def phases(req: DataFrame, length: int, p: int, w: int) -> DataFrame:
    """(stream, phase, moved): L1 distance of each time slice's curve from that of the slice before."""
    cut = req.withColumn("phase", F.floor((F.col("t") - 1) / length))
    own = cut.select(F.to_json(F.struct("stream", "phase")).alias("stream"), (F.col("t") - F.col("phase") * length).alias("t"), "block")
    each = exact.curve(own, p=p, w=w)
    named = F.from_json("stream", "stream string, phase long")
    flat = each.select(named.getField("stream").alias("stream"), named.getField("phase").alias("phase"), "x", "hit_rate")
    before = flat.select("stream", (F.col("phase") + 1).alias("phase"), "x", F.col("hit_rate").alias("earlier"))
    return flat.join(before, ["stream", "phase", "x"]).groupBy("stream", "phase").agg(F.sum(F.abs(F.col("hit_rate") - F.col("earlier"))).alias("moved"))


def summary(req_d: DataFrame) -> DataFrame:
    """(stream, mean_d, median_d, cold_share): locality in three numbers."""
    return req_d.groupBy("stream").agg(F.avg("d").alias("mean_d"), F.percentile("d", 0.5).alias("median_d"), F.avg(F.col("r").isNull().cast("double")).alias("cold_share"))


def knee(curve: DataFrame) -> DataFrame:
    """(stream, x): the point after which gains fall most."""
    gain = marginal(curve)
    drop = gain.withColumn("drop", F.col("gain") - F.lead("gain").over(Window.partitionBy("stream").orderBy("x")))
    return drop.where("drop IS NOT NULL").groupBy("stream").agg(F.max_by("x", F.struct(F.round("drop", 9), -F.col("x"))).alias("x"))


def adaptive_points(curve: DataFrame, p: int) -> DataFrame:
    """(stream, x, cache_size, hit_rate): p points of a fine curve, each next one halving the widest vertical gap; a later pass, not a streaming one."""

    def one(pdf):
        pdf = pdf.sort_values("x").reset_index(drop=True)
        rates = [0.0, *pdf["hit_rate"].tolist()]
        chosen = [0, len(rates) - 1]
        while len(chosen) - 1 < min(p, len(rates) - 1):
            gaps = [(rates[b] - rates[a], -a, b) for a, b in zip(chosen, chosen[1:], strict=False) if b - a > 1]
            if not gaps:
                break
            _, a, b = max(gaps)
            a = -a
            middle = (rates[a] + rates[b]) / 2
            chosen.append(min(range(a + 1, b), key=lambda i: (abs(rates[i] - middle), -i if rates[i] <= middle else i)))
            chosen.sort()
        return pdf.iloc[[i - 1 for i in chosen[1:]]][["stream", "x", "cache_size", "hit_rate"]]

    return curve.groupBy("stream").applyInPandas(one, "stream string, x int, cache_size long, hit_rate double")


def multiplicative_witness(with_member: DataFrame, without: DataFrame) -> DataFrame:
    """(case, hits): two streams that differ in their last request have one hit and none, so no relative error is allowed in telling them apart."""
    both = with_member.withColumn("stream", F.lit("member")).unionByName(without.withColumn("stream", F.lit("fresh")))
    n = curves.request_count(both).agg(F.max("n")).first()[0] or 1
    return exact.curve(both, p=1, w=n).select(F.col("stream").alias("case"), "hits")
