"""Dense request times 1..m without a one-task window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.storage import materialise

INDEX_BITS = 33  # of monotonically_increasing_id: place of a row in its partition


def dense_time(df: DataFrame, order: list[str], stream: list[str] | tuple = (), strict: bool = False, spread=None) -> DataFrame:
    """Add `t`: 1..m by order, in each stream.

    spread turns the sorted rows into those to be numbered, in place, as an explode of a
    text's words; it keeps the stream's columns.

    Rows are dealt by ranges of (stream, order) and sorted; a row's place is its
    partition's offset plus its place within it. Only one count for each partition is
    combined, so neither a long stream nor many streams meet in one task. With
    strict, equal order keys raise, else they are numbered as they come.
    """
    keys = [*stream, *order]
    if not keys:
        raise ValueError("an order is needed")
    dealt = df.repartitionByRange(*keys).sortWithinPartitions(*keys)
    placed = materialise((spread(dealt) if spread else dealt).withColumn("__id", F.monotonically_increasing_id()), "dense-time")
    part = F.shiftright("__id", INDEX_BITS)
    counts = placed.groupBy(part.alias("__part")).agg(F.count(F.lit(1)).alias("__n"))
    offsets = counts.withColumn("__before", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("__n")
    row = placed.withColumn("__part", part).join(F.broadcast(offsets), "__part")
    row = row.withColumn("__pos", F.col("__before") + F.col("__id").bitwiseAND(F.lit((1 << INDEX_BITS) - 1)))
    if strict and df.groupBy(*keys).count().where("count > 1").limit(1).count():
        raise ValueError("order keys repeat: requests have no total order")
    extra = ["__id", "__part", "__before", "__pos"]
    if not stream:
        return row.withColumn("t", F.col("__pos") + 1).drop(*extra)
    first = row.groupBy(*stream).agg(F.min("__pos").alias("__first"))
    cond = [row[c].eqNullSafe(first[c]) for c in stream]
    joined = row.join(first, cond[0] if len(cond) == 1 else [*cond])
    for c in stream:
        joined = joined.drop(first[c])
    return joined.withColumn("t", F.col("__pos") - F.col("__first") + 1).drop(*extra, "__first")


def dense_time_windowed(df: DataFrame, order: list[str], stream: list[str] | tuple = ()) -> DataFrame:
    """The same by a plain window; for many short streams, each within one task."""
    return df.withColumn("t", F.row_number().over(Window.partitionBy(*stream).orderBy(*order)).cast("long"))


def request_stream(df: DataFrame, block, order: list[str], stream=None, nulls: str = "drop") -> DataFrame:
    """(stream, t, block) of the rows of df, timed by order; stream is a column or None for one stream."""
    block = F.col(block) if isinstance(block, str) else block
    name = F.lit("all") if stream is None else F.col(stream).cast("string") if isinstance(stream, str) else stream.cast("string")
    keyed = df.select(name.alias("stream"), block.cast("long").alias("block"), *[F.col(c).alias(f"__o{i}") for i, c in enumerate(order)])
    if nulls == "drop":
        keyed = keyed.where("block IS NOT NULL")
    elif nulls == "error" and keyed.where("block IS NULL").limit(1).count():
        raise ValueError("requests without a block")
    return dense_time(keyed, [f"__o{i}" for i in range(len(order))], ["stream"]).select("stream", "t", "block")
