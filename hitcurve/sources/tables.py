"""Reading tables, files, streams and literals as request rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    """One of the given tables, pruned to cols."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def files(spark: SparkSession, path: str, fmt: str, schema: StructType | str) -> DataFrame:
    """csv, json, orc, text or parquet with an explicit schema."""
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def stream(spark: SparkSession, path: str, schema: StructType | str, max_files: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", max_files) if max_files else reader).parquet(path)


def rate_stream(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def literal(spark: SparkSession, blocks: list[int], stream: str = "all") -> DataFrame:
    """A short request list, in order."""
    return spark.createDataFrame([(stream, i + 1, b) for i, b in enumerate(blocks)], "stream string, t long, block long")


def md5_block(value: Column) -> Column:
    """60 bits of an md5 as a block number; equal in every SQL engine."""
    return F.conv(F.substring(F.md5(value), 1, 15), 16, 10).cast("long")


def encode(df: DataFrame, col: str, how: str = "md5_60") -> DataFrame:
    """Add `block`, a number for the values of col: dense (exact ranks), md5_60 (portable) or xx64 (fastest).

    dense numbers distinct values first, so its one-task ranking never sees requests.
    """
    if how == "md5_60":
        return df.withColumn("block", md5_block(F.col(col).cast("string")))
    if how == "xx64":
        return df.withColumn("block", F.xxhash64(col))
    if how == "dense":
        from hitcurve.operators.ordinal import dense_time

        ranks = dense_time(df.select(F.col(col).alias("__value")).where("__value IS NOT NULL").distinct(), ["__value"]).selectExpr("__value", "t AS block")
        return df.join(ranks, df[col] == ranks["__value"]).drop("__value")
    raise ValueError(f"unknown encoding {how}")


def composite_key(*cols: str) -> Column:
    """A block number for several columns, packed into a struct."""
    return F.xxhash64(F.struct(*cols))


def tokens(df: DataFrame, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """keep, pos and token: lower-cased words, split at ASCII white space, without empty ones."""
    words = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[ \t\n\x0B\f\r]+"), lambda w: w != "")
    return df.select(*(keep or []), F.posexplode(words).alias("pos", "token"))


def event_props(df: DataFrame) -> DataFrame:
    """Events with the number in their JSON props, read both ways, and written again."""
    parsed = F.from_json("props", "k BIGINT")
    return df.withColumns({"k": F.get_json_object("props", "$.k").cast("long"), "k_parsed": parsed.getField("k"), "props_again": F.to_json(parsed)})


def url_parts(df: DataFrame) -> DataFrame:
    return df.select("*", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"), F.length("url").cast("long").alias("url_length"))
