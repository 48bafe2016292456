"""Functions for SQL users: Arrow twins of the hashes, a matrix aggregate, curve points as a table."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hitcurve.functions.hashing import PolyHash, hash_pair, trailing_zeros_of

HASH = PolyHash(4, 1)


@F.pandas_udf(T.LongType())
def poly_hash(block: pd.Series) -> pd.Series:
    return pd.Series(HASH.values(block.to_numpy(np.int64)))


@F.pandas_udf(T.IntegerType())
def trailing_zeros(h: pd.Series) -> pd.Series:
    return pd.Series(trailing_zeros_of(h.to_numpy(np.int64), 63)).astype("int32")


def packed_matrix(req: DataFrame, w: int = 15, columns: int = 64, rows: int = 16) -> DataFrame:
    """(stream, matrix): stamps of each stream packed into bytes by a grouped aggregate; for streams that fit a task."""

    @F.pandas_udf("binary")
    def stamped_matrix_agg(t: pd.Series, block: pd.Series) -> bytes:
        row, col = hash_pair(1, 0, 4)
        blocks, win = block.to_numpy(np.int64), -(-t.to_numpy(np.int64) // w)
        rho, c = trailing_zeros_of(row.values(blocks), rows - 1), col.values(blocks) % columns
        stamps = np.zeros((rows, columns), np.int32)
        for r in range(rows):
            at = rho >= r
            np.maximum.at(stamps[r], c[at], win[at])
        return stamps.tobytes()

    return req.groupBy("stream").agg(stamped_matrix_agg("t", "block").alias("matrix"))


@F.udtf(returnType=T.StructType([T.StructField("x", T.IntegerType()), T.StructField("hits", T.DoubleType())]))
class HitCurvePoints:
    """Points 1..p of a histogram given as an array of counts."""

    def eval(self, h: list, p: int):
        total = 0
        for x in range(1, p + 1):
            total += h[x - 1] if x <= len(h) else 0
            yield x, float(total)


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("poly_hash", poly_hash)
    spark.udf.register("trailing_zeros", trailing_zeros)
    spark.udtf.register("hit_curve_points", HitCurvePoints)


def points_by_udtf(req: DataFrame, w: int = 15, p: int = 4) -> DataFrame:
    from hitcurve.operators import curves, reuse

    spark = req.sparkSession
    register(spark)
    curves.as_array(curves.histogram(reuse.distance(req), w), p).createOrReplaceTempView("histograms")
    return spark.sql(f"SELECT stream, c.x, c.hits FROM histograms, LATERAL hit_curve_points(h, {int(p)}) c")


def sql_curve(spark: SparkSession, req: DataFrame, w: int, p: int) -> DataFrame:
    """The curve by plain SQL over a view of distances."""
    from hitcurve.operators import reuse

    reuse.distance(req).createOrReplaceTempView("distances")
    return spark.sql(f"""
        SELECT g.stream, CAST(g.x AS INT) AS x, CAST(coalesce(sum(h.n) OVER (PARTITION BY g.stream ORDER BY g.x), 0) AS DOUBLE) AS hits
        FROM (SELECT s.stream, r.id AS x FROM (SELECT DISTINCT stream FROM distances) s CROSS JOIN range(1, {int(p) + 1}) r) g
        LEFT JOIN (SELECT stream, ceil(d / {int(w)}) AS x, count(*) AS n FROM distances WHERE d IS NOT NULL GROUP BY 1, 2) h
        ON g.stream = h.stream AND g.x = h.x""")


def grouping_sets(rows: DataFrame, k: int) -> DataFrame:
    """Hit rates by event type, by day and over all, through SQL grouping sets."""
    rows.createOrReplaceTempView("hit_rows")
    return rows.sparkSession.sql(f"""
        SELECT event_type, day, CAST(grouping_id(event_type, day) AS BIGINT) AS grouping, count(*) AS requests,
               round(avg(CASE WHEN d <= {int(k)} THEN 1.0D ELSE 0.0D END), 9) AS hit_rate
        FROM hit_rows GROUP BY GROUPING SETS ((event_type), (day), ())""")
