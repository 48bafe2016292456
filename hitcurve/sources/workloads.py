"""Named request streams over the given tables, as Spark plans and as SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hitcurve.operators.ordinal import dense_time, request_stream
from hitcurve.sources import tables

LINE_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
HAND = [5, 3, 6, 3, 6, 6, 6, 5, 1, 4, 2, 6]

#: id: (table, block, order, stream); block and stream are SQL that Spark and DuckDB share.
COLUMN_STREAMS = {
    "S1": ("events", "user_id", ["ts", "event_id"], None),
    "S3": ("lineitem", "l_suppkey", LINE_ORDER, None),
    "S4": ("lineitem", "l_partkey", LINE_ORDER, None),
    "S5": ("orders", "o_custkey", ["o_orderdate", "o_orderkey"], None),
    "S10": ("events", "user_id", ["ts", "event_id"], "event_type"),
    "S11": ("lineitem", "l_partkey", LINE_ORDER, "l_returnflag"),
    "S11b": ("orders", "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderpriority"),
    "S12": ("embeddings", "label", ["vec_id"], None),
}
HASHED_STREAMS = {
    "S8": ("documents", "text", ["doc_id"], None),
    "S8lang": ("documents", "text", ["doc_id"], "lang"),
    "S8source": ("documents", "text", ["doc_id"], "source"),
    "S9": ("pages", "url", ["page_id"], None),
}
TOKEN_STREAMS = {"S6": ("documents", ["doc_id"], None), "S7": ("conversations", ["conv_id", "turn"], None), "S7role": ("conversations", ["conv_id", "turn"], "role")}
#: Jobs of the hand-made stream G7 on given tables.
HAND_STREAMS = {"G7customer": ("customer", "c_nationkey", ["c_custkey"], None), "G7nation": ("nation", "n_regionkey", ["n_nationkey"], None)}
NAMES = [*COLUMN_STREAMS, "S2", *HASHED_STREAMS, *TOKEN_STREAMS, "G1", "G2", "G3", "G4", "G5", "G6a", "G6b", "G7"]


def build(spark: SparkSession, sf_dir: str, wid: str, **params) -> DataFrame:
    """(stream, t, block) of a workload. G1 takes repeats, G4 sweeps."""
    if wid in COLUMN_STREAMS or wid in HAND_STREAMS:
        name, block, order, stream = (COLUMN_STREAMS | HAND_STREAMS)[wid]
        return request_stream(tables.table(spark, sf_dir, name, list(dict.fromkeys([block, *order, *([stream] if stream else [])]))), block, order, stream)
    if wid == "S2":
        return request_stream(tables.event_props(tables.table(spark, sf_dir, "events", ["ts", "event_id", "props"])), "k", ["ts", "event_id"])
    if wid in HASHED_STREAMS:
        name, text, order, stream = HASHED_STREAMS[wid]
        return request_stream(tables.table(spark, sf_dir, name), tables.md5_block(F.col(text)), order, stream)
    if wid in TOKEN_STREAMS:
        name, order, stream = TOKEN_STREAMS[wid]
        return token_stream(tables.table(spark, sf_dir, name), order, stream)
    if wid == "G7":
        return tables.literal(spark, HAND)
    parts = tables.table(spark, sf_dir, "part", ["p_partkey"])
    if wid == "G1":
        rounds = spark.range(params.get("repeats", 3)).select(F.col("id").alias("round"))
        return request_stream(parts.crossJoin(F.broadcast(rounds)), "p_partkey", ["round", "p_partkey"])
    if wid == "G2":
        return request_stream(tables.table(spark, sf_dir, "events", ["ts", "event_id"]), F.lit(1), ["ts", "event_id"])
    if wid == "G3":
        return request_stream(tables.table(spark, sf_dir, "orders", ["o_orderdate", "o_orderkey"]), "o_orderkey", ["o_orderdate", "o_orderkey"])
    if wid == "G4":
        rounds = spark.range(params.get("sweeps", 4)).select(F.col("id").alias("round"))
        both = tables.table(spark, sf_dir, "supplier", ["s_suppkey"]).crossJoin(F.broadcast(rounds))
        turned = both.withColumn("place", F.when(F.col("round") % 2 == 0, F.col("s_suppkey")).otherwise(-F.col("s_suppkey")))
        return request_stream(turned, "s_suppkey", ["round", "place"])
    if wid == "G5":
        lines = tables.table(spark, sf_dir, "lineitem", LINE_ORDER)
        middle = parts.agg(F.expr("percentile(p_partkey, 0.5)")).first()[0] or 0
        phase = lines.withColumn("phase", (F.col("l_partkey") >= middle).cast("int"))
        return request_stream(phase, "l_partkey", ["phase", *LINE_ORDER])
    if wid in ("G6a", "G6b"):
        last = parts.agg((F.max("p_partkey") if wid == "G6a" else F.max("p_partkey") + 1).alias("p_partkey")).select("p_partkey", F.lit(1).alias("late"))
        return request_stream(parts.select("p_partkey", F.lit(0).alias("late")).unionByName(last), "p_partkey", ["late", "p_partkey"])
    raise ValueError(f"unknown workload {wid}")


def token_stream(texts: DataFrame, order: list[str], stream: str | None = None) -> DataFrame:
    """(stream, t, block) of the words of texts, by order and place. Texts are sorted, not words, unless order keys repeat, whose words alternate by place."""
    keep = [*order, *([stream] if stream else [])]
    if texts.groupBy(*keep).count().where("count > 1").limit(1).count():
        return request_stream(tables.tokens(texts, keep=keep), tables.md5_block(F.col("token")), [*order, "pos"], stream)
    named = texts.select((F.col(stream).cast("string") if stream else F.lit("all")).alias("stream"), *order, "text")
    words = lambda df: tables.tokens(df, keep=["stream"]).select("stream", tables.md5_block(F.col("token")).alias("block"))
    return dense_time(named, order, ["stream"], spread=words).select("stream", "t", "block")


def sql(wid: str) -> str | None:
    """SELECT stream, t, block of a workload for DuckDB; from the tables alone."""
    number = "row_number() OVER (PARTITION BY {s} ORDER BY {o})"

    def select(block: str, order: list[str], source: str, stream: str | None) -> str:
        name = f"CAST({stream} AS VARCHAR)" if stream else "'all'"
        t = number.format(s=stream or "1", o=", ".join(order))
        return f"SELECT {name} AS stream, {t} AS t, CAST({block} AS BIGINT) AS block FROM {source}"

    md5 = "CAST('0x' || substr(md5({}), 1, 15) AS BIGINT)"
    if wid in COLUMN_STREAMS or wid in HAND_STREAMS:
        name, block, order, stream = (COLUMN_STREAMS | HAND_STREAMS)[wid]
        return select(block, order, name, stream)
    if wid == "S2":
        return select("json_extract(props, '$.k')", ["ts", "event_id"], "events", None)
    if wid in HASHED_STREAMS:
        name, text, order, stream = HASHED_STREAMS[wid]
        return select(md5.format(text), order, name, stream)
    if wid in ("S7", "S7role"):
        name, order, stream = TOKEN_STREAMS[wid]
        keep = ", ".join([*order, *([stream] if stream else [])])
        words = r"regexp_extract_all(lower(text), '[^ \t\n\x0B\f\r]+')"
        source = f"(SELECT {keep}, pos, ws[pos] AS token FROM (SELECT {keep}, {words} AS ws, unnest(range(1, len({words}) + 1)) AS pos FROM {name}))"
        return select(md5.format("token"), [*order, "pos"], source, stream)
    if wid == "G1":
        return select("p_partkey", ["round", "p_partkey"], "(SELECT p_partkey, round FROM part, range(3) r(round))", None)
    if wid == "G2":
        return select("1", ["ts", "event_id"], "events", None)
    if wid == "G3":
        return select("o_orderkey", ["o_orderdate", "o_orderkey"], "orders", None)
    if wid == "G4":
        return select("s_suppkey", ["round", "CASE WHEN round % 2 = 0 THEN s_suppkey ELSE -s_suppkey END"], "(SELECT s_suppkey, round FROM supplier, range(4) r(round))", None)
    if wid == "G5":
        return select("l_partkey", ["l_partkey >= (SELECT quantile_cont(p_partkey, 0.5) FROM part)", *LINE_ORDER], "lineitem", None)
    if wid in ("G6a", "G6b"):
        last = "max(p_partkey)" if wid == "G6a" else "max(p_partkey) + 1"
        return select("p_partkey", ["late", "p_partkey"], f"(SELECT p_partkey, 0 AS late FROM part UNION ALL SELECT {last}, 1 FROM part)", None)
    if wid == "G7":
        rows = ", ".join(f"('all', {i + 1}, {b})" for i, b in enumerate(HAND))
        return f"SELECT stream, CAST(t AS BIGINT) AS t, CAST(block AS BIGINT) AS block FROM (VALUES {rows}) v(stream, t, block)"
    return None  # S6: a definition by joins takes too long in SQL


def numbered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with their dense time."""
    return dense_time(tables.table(spark, sf_dir, "events"), ["ts", "event_id"])
