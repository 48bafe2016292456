"""Relational operators around request sequences."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def filter_requests(df: DataFrame, cond: Column | str) -> DataFrame:
    return df.where(cond)


def time_slice(df: DataFrame, lo, hi, column: str = "ts") -> DataFrame:
    """Rows of lo <= column < hi; before times are made dense."""
    return df.where((F.col(column) >= lo) & (F.col(column) < hi))


def enrich(req: DataFrame, dim: DataFrame, on: str, rows: int = 1_000_000) -> DataFrame:
    """Join a dimension, broadcast if it has at most `rows` rows."""
    small = dim.limit(rows + 1).count() <= rows
    return req.join(F.broadcast(dim) if small else dim, on)


def join_merge(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    return a.join(b.hint("merge"), on)


def join_hash(a: DataFrame, b: DataFrame, on: str) -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on)


def asof(left: DataFrame, right: DataFrame, on: str, by: str, value: str) -> DataFrame:
    """Each left row with the last right value at or before it, for equal `by`: union, sort and carry."""
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("__left"))
    b = right.select(by, on, value, F.lit(0).alias("__left"))
    upto = Window.partitionBy(by).orderBy(on, "__left").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(upto)).where("__left = 1").drop("__left")


def reused_blocks(req: DataFrame) -> DataFrame:
    """Requests whose block occurs again or before."""
    often = req.groupBy("stream", "block").count().where("count > 1").select("stream", "block")
    return req.join(often, ["stream", "block"], "left_semi")


def cold_blocks(req: DataFrame) -> DataFrame:
    """Requests whose block occurs once."""
    often = req.groupBy("stream", "block").count().where("count > 1").select("stream", "block")
    return req.join(often, ["stream", "block"], "left_anti")


def near_requests(df: DataFrame, seconds: int, key: str = "user_id") -> DataFrame:
    """Pairs of rows of one key within so many seconds; an equi-join on hours first."""
    wide = max(3600, seconds)
    s = F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000
    a = df.select(key, F.col("event_id").alias("a"), s.alias("sa")).withColumn("slot", F.floor(F.col("sa") / wide))
    b = df.select(key, F.col("event_id").alias("b"), s.alias("sb")).withColumn("slot", F.floor(F.col("sb") / wide))
    spread = a.withColumn("slot", F.explode(F.array(F.col("slot"), F.col("slot") + 1)))
    return spread.join(b, [key, "slot"]).where(f"sb > sa AND sb - sa <= {seconds}").select(key, "a", "b")


def block_frequency(req: DataFrame) -> DataFrame:
    return req.groupBy("stream", "block").agg(F.count(F.lit(1)).alias("requests"))


def block_timeline(req: DataFrame) -> DataFrame:
    """Sorted request times of each block."""
    return req.groupBy("stream", "block").agg(F.sort_array(F.collect_list("t")).alias("times"))


def distinct_blocks(req: DataFrame, how: str = "exact") -> DataFrame:
    if how == "exact":
        return req.groupBy("stream").agg(F.count_distinct("block").alias("n"))
    from hitcurve.functions.f0 import native

    return native(req, how)


def hit_breakdown(rows: DataFrame, k: int, dims: list[str], how: str = "cube") -> DataFrame:
    """Hit rate of a cache of k blocks over all groupings of dims."""
    hit = F.coalesce((F.col("d") <= k).cast("double"), F.lit(0.0))
    grouped = {"cube": rows.cube, "rollup": rows.rollup}[how](*dims)
    return grouped.agg(F.grouping_id().cast("long").alias("grouping"), F.count(F.lit(1)).alias("requests"), F.round(F.avg(hit), 9).alias("hit_rate"))


def distance_percentiles(req_d: DataFrame, qs: list[float]) -> DataFrame:
    return req_d.groupBy("stream").agg(*[F.percentile("d", q).alias(f"p{round(q * 100)}") for q in qs])


def weighted_rate(rows: DataFrame, k: int, weight: str) -> DataFrame:
    """Share of the weight that hits."""
    w = F.col(weight).cast("decimal(18,2)")
    hit = F.sum(F.when(F.col("d") <= k, w).otherwise(F.lit(0).cast("decimal(18,2)")))
    return rows.groupBy("stream").agg(F.round(hit.cast("double") / F.sum(w).cast("double"), 9).alias("weighted_rate"))


def hits_at(req_d: DataFrame, ks: list[int]) -> DataFrame:
    return req_d.groupBy("stream").agg(*[F.count_if(F.coalesce(F.col("d") <= k, F.lit(False))).alias(f"hits_{k}") for k in ks])


def rank_blocks(req: DataFrame) -> DataFrame:
    """Blocks by requests, under every ranking function."""
    by = Window.partitionBy("stream").orderBy(F.desc("requests"))
    strict = Window.partitionBy("stream").orderBy(F.desc("requests"), "block")
    return block_frequency(req).select(
        "stream", "block", "requests", F.row_number().over(strict).alias("rn"), F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("dr"),
        F.ntile(4).over(strict).alias("quarter"), F.round(F.percent_rank().over(by), 9).alias("pr"), F.round(F.cume_dist().over(by), 9).alias("cd"),
    )


def trailing_requests(df: DataFrame, seconds: int, key: str = "user_id") -> DataFrame:
    """Requests of the key in the seconds up to each one, itself included."""
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    frame = Window.partitionBy(key).orderBy("us").rangeBetween(-seconds * 1_000_000, 0)
    return df.withColumn("us", micros).select("event_id", key, F.count(F.lit(1)).over(frame).alias("trailing"))


def window_edges(req: DataFrame, w: int) -> DataFrame:
    """First, second and last block of each time window."""
    frame = Window.partitionBy("stream", "win").orderBy("t").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    cut = req.withColumn("win", F.ceil(F.col("t") / w))
    return cut.select("stream", "win", F.first("block").over(frame).alias("first"), F.nth_value("block", 2).over(frame).alias("second"), F.last("block").over(frame).alias("last")).distinct()


def ordered(req: DataFrame) -> DataFrame:
    return req.orderBy("stream", "t")


def hottest(req: DataFrame, k: int, per: str | None = None) -> DataFrame:
    """The k most requested blocks, of all or of each stream."""
    counts = req.groupBy(*([per] if per else []), "block").agg(F.count(F.lit(1)).alias("requests"))
    if per is None:
        return counts.orderBy(F.desc("requests"), "block").limit(k)
    rank = F.row_number().over(Window.partitionBy(per).orderBy(F.desc("requests"), "block"))
    return counts.withColumn("rank", rank).where(F.col("rank") <= k)


def head(df: DataFrame, order: str, n: int, offset: int = 0) -> DataFrame:
    return df.orderBy(order).offset(offset).limit(n)


def phase_sets(req: DataFrame, split: int) -> DataFrame:
    """(kind, blocks): sizes of union, intersection and differences of the blocks before and after a time."""
    a, b = req.where(F.col("t") <= split).select("block"), req.where(F.col("t") > split).select("block")
    sets = {"union": a.union(b).distinct(), "union_all": a.unionByName(b), "intersect": a.intersect(b), "intersect_all": a.intersectAll(b), "except": a.subtract(b), "except_all": a.exceptAll(b), "except_back": b.subtract(a)}
    out = None
    for name, df in sets.items():
        row = df.agg(F.count(F.lit(1)).alias("blocks")).select(F.lit(name).alias("kind"), "blocks")
        out = row if out is None else out.unionAll(row)
    return out


def new_blocks(req: DataFrame, split: int, how: str = "exact") -> DataFrame:
    """(stream, fresh): blocks seen after a time and not up to it, counted or by a sketch of the difference."""
    late, early = req.where(F.col("t") > split), req.where(F.col("t") <= split)
    if how == "exact":
        return late.select("stream", "block").subtract(early.select("stream", "block")).groupBy("stream").agg(F.count(F.lit(1)).alias("fresh"))
    a = late.groupBy("stream").agg(F.theta_sketch_agg("block", F.lit(14)).alias("a"))
    b = early.groupBy("stream").agg(F.theta_sketch_agg("block", F.lit(14)).alias("b"))
    return a.join(b, "stream").select("stream", F.theta_sketch_estimate(F.theta_difference("a", "b")).cast("double").alias("fresh"))


def time_parts(df: DataFrame) -> DataFrame:
    ts = F.col("ts").cast("timestamp")
    return df.select("event_id", F.date_format(F.date_trunc("hour", ts), "yyyy-MM-dd HH:mm:ss").alias("hour_start"), F.unix_micros(ts).alias("us"), F.datediff(F.to_date(ts), F.lit("2024-01-01")).cast("long").alias("days"), F.extract(F.lit("DOW"), ts).cast("long").alias("dow"), F.hour(ts).cast("long").alias("hour"))


def scalars(df: DataFrame) -> DataFrame:
    """Mathematical and null functions on orders."""
    price, key = F.col("o_totalprice"), F.col("o_custkey")
    return df.select(
        "o_orderkey", F.ceil(price / 1000).alias("up"), F.floor(price / 1000).alias("down"), F.round(F.log2(price), 6).alias("lg"), F.round(F.ln(price), 6).alias("ln"),
        F.pow(F.pmod(key, F.lit(10)).cast("double"), F.lit(2.0)).alias("sq"), F.bit_count(key).cast("long").alias("ones"), key.bitwiseAND(F.lit(7)).alias("low"),
        F.shiftright(key, 3).alias("high"), F.when(price > 100_000, F.lit("large")).when(price > 10_000, F.lit("middle")).otherwise(F.lit("small")).alias("class"),
        F.nullif(F.pmod(key, F.lit(5)), F.lit(0).cast("long")).alias("maybe"), F.coalesce(F.nullif(F.pmod(key, F.lit(5)), F.lit(0).cast("long")), F.lit(-1).cast("long")).alias("surely"),
    )
