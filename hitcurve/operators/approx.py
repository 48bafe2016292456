"""Approximate curves from one stamped matrix: sequential, block-parallel and streaming plans."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.functions.config import CurveConfig, derive
from hitcurve.operators import curves
from hitcurve.operators.suffix import UNIT, StampedMatrix, stamped_cells
from hitcurve.operators.sweep import PIECE, replay, replay_sets
from hitcurve.storage import materialise

BLOCK_REQUESTS = 1 << 20
LEAST_BLOCK = 1 << 15
FIXED = "stream string, bucket int, units long"


def matrix(cfg: CurveConfig, stamps: np.ndarray | None = None, expected_windows: int = 256) -> StampedMatrix:
    return StampedMatrix(cfg.rows, cfg.columns, cfg.copies, cfg.seed, cfg.degree, cfg.monotone, cfg.one_sided, cfg.clip_to, stamps, expected_windows, cfg.readout)


def _rows(stream: str, hist: np.ndarray):
    import pandas as pd

    return pd.DataFrame({"stream": stream, "bucket": np.arange(len(hist), dtype=np.int32), "units": hist})


def sequential(req: DataFrame, cfg: CurveConfig) -> DataFrame:
    """(stream, bucket, units): one pass in time order, a task for each stream, for monotone estimates and as the reference of block_parallel."""

    def one(pdf):
        pdf = pdf.sort_values("t")
        blocks = pdf["block"].to_numpy()
        # no more sets of blocks than windows
        few = 1 << min(62, pdf["block"].nunique()) <= len(blocks) // cfg.inner_w
        hist = replay_sets(blocks, matrix(replace(cfg, monotone=False)), cfg.inner_w, cfg.inner_p, cfg.monotone) if few else replay(blocks, 1, matrix(cfg), cfg.inner_w, cfg.inner_p)
        return _rows(pdf["stream"].iloc[0], hist)

    return req.groupBy("stream").applyInPandas(one, FIXED)


def seeds(cells: DataFrame) -> DataFrame:
    """(stream, blk, copy, row, col, stamp): for each time block, the stamps of all earlier ones.

    As many rows as blocks times cells: with 4096 columns some 4 in 100 of the requests of blocks of BLOCK_REQUESTS.
    """
    upto = cells.withColumn("until", F.lead("blk").over(Window.partitionBy("stream", "copy", "row", "col").orderBy("blk")))
    held = upto.withColumn("stamp", F.max("stamp").over(Window.partitionBy("stream", "copy", "row", "col").orderBy("blk").rowsBetween(Window.unboundedPreceding, 0)))
    last = cells.groupBy("stream").agg(F.max("blk").alias("last"))
    spread = held.join(last, "stream").where("blk < last")
    to = F.coalesce("until", "last")
    return spread.select("stream", F.explode(F.sequence(F.col("blk") + 1, to)).alias("blk"), "copy", "row", "col", "stamp")


def block_parallel(req: DataFrame, cfg: CurveConfig, block_requests: int = BLOCK_REQUESTS, carried: DataFrame | None = None) -> DataFrame:
    """(stream, bucket, units): equal to the sequential pass, over time blocks in parallel.

    carried holds the cells (stream, copy, row, col, stamp) of all requests before
    these, whose first one then must open a window.

    Stamps merge by maximum, so a block starts from the running maximum over earlier
    blocks; their cells, not their requests, are all it needs. Masses are whole
    millionths, so their sums are the same for any number of blocks.
    """
    length = max(cfg.inner_w, block_requests // cfg.inner_w * cfg.inner_w)
    timed = materialise(req.select("stream", "t", "block", F.floor((F.col("t") - 1) / length).alias("blk")), "requests")
    keyed = timed.withColumn("stream", F.to_json(F.struct("stream", "blk")))
    own = stamped_cells(keyed, cfg.inner_w, cfg.columns, cfg.rows, cfg.copies, cfg.seed, cfg.degree, cfg.readout)
    named = F.from_json("stream", "stream string, blk long")
    cells = own.select(named.getField("stream").alias("stream"), named.getField("blk").alias("blk"), "copy", "row", "col", "stamp")
    if carried is not None:
        first = timed.groupBy("stream").agg((F.min("blk") - 1).alias("blk"))
        cells = cells.unionByName(carried.join(first, "stream").select(*cells.columns))
    begin = seeds(cells)

    def run(batches):
        key = store = None
        held: list[np.ndarray] = []

        def done(whole: bool):
            """Replay what is held, up to a window's start unless it is the whole rest."""
            nonlocal store, start, held
            blocks = np.concatenate(held)
            n = len(blocks) if whole else (start - 1 + len(blocks)) // cfg.inner_w * cfg.inner_w - start + 1
            if store is None:
                store = matrix(cfg, stamps)
            hist = replay(blocks[:n], start, store, cfg.inner_w, cfg.inner_p)
            start, held = start + n, [blocks[n:]] if n < len(blocks) else []
            return _rows(key[0], hist)

        for pdf in batches:
            change = (pdf["stream"].ne(pdf["stream"].shift()) | pdf["blk"].ne(pdf["blk"].shift())).to_numpy()
            heads = np.flatnonzero(change)
            for low, high in zip(heads, [*heads[1:], len(pdf)], strict=True):
                part = pdf.iloc[low:high]
                of = (part["stream"].iloc[0], int(part["blk"].iloc[0]))
                if of != key:
                    if held:
                        yield done(True)
                    key, store, start = of, None, 0
                    stamps = np.zeros((cfg.copies, cfg.rows, cfg.columns), np.int64)
                cell = (part["copy"] >= 0).to_numpy()
                seeded, rows = part[cell], part[~cell]
                stamps[seeded["copy"].to_numpy(), seeded["row"].to_numpy(), seeded["col"].to_numpy()] = seeded["t"].to_numpy()
                if len(rows):
                    start = start or int(rows["t"].iloc[0])
                    held.append(rows["block"].to_numpy())
                if sum(map(len, held)) >= PIECE + cfg.inner_w:
                    yield done(False)
        if held:
            yield done(True)

    # a block's cells, then its requests in order, never a whole block at once
    none = F.lit(-1)
    rows = timed.select("stream", "blk", none.alias("first"), "t", "block", none.alias("copy"), none.alias("row"), none.alias("col"))
    seeded = begin.select("stream", "blk", F.lit(-2).alias("first"), F.col("stamp").alias("t"), F.lit(0).cast("long").alias("block"), *[F.col(c).cast("int") for c in ("copy", "row", "col")])
    tasks = int(req.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # the blocks of a stream go round the tasks, as hashes of a few would not
    dealt = rows.unionByName(seeded).withColumn("task", F.pmod(F.xxhash64("stream") + F.col("blk"), F.lit(tasks)).cast("int")).repartitionById(tasks, "task").drop("task")
    parts = dealt.sortWithinPartitions("stream", "blk", "first", "t").drop("first").mapInPandas(run, FIXED)
    return parts.groupBy("stream", "bucket").agg(F.sum("units").alias("units"))


def finish(units: DataFrame, sizes: DataFrame, cfg: CurveConfig) -> DataFrame:
    """The curve at p points, and p + 1 if beyond, from fixed-point masses at the inner points."""
    hist = units.select("stream", "bucket", (F.col("units") / UNIT).alias("h"))
    inner = curves.from_histogram(hist, sizes, cfg.inner_w, cfg.inner_p)
    if not cfg.double_points:
        return inner
    return inner.where(F.col("x") % 2 == 0).withColumn("x", (F.col("x") / 2).cast("int"))


def curve(
    req: DataFrame, p: int | None = None, eps: float = 0.1, mode: str = "practical", plan: str | None = None, cfg: CurveConfig | None = None, block_requests: int | None = None, n: int | None = None, **more
) -> DataFrame:
    """The approximate curve at p points an even width apart, from the parameters that config.derive takes.

    n, the number of blocks, may be given, as for a stream whose key space is known;
    else a pre-pass counts it. Estimates are clipped at n. In practical mode they are
    neither one-sided nor forced to be monotone; theory mode makes them both, which
    needs each suffix's greatest estimate and so the sequential plan. Otherwise time
    blocks run in parallel, as many as cores within LEAST_BLOCK and BLOCK_REQUESTS
    unless given, with the same result as the sequential plan.
    """
    if n is None and cfg is None:
        sizes = materialise(curves.request_count(req), "sizes")
        n, m = sizes.agg(F.max("n"), F.max("m")).first()
    else:
        sizes = materialise(req.groupBy("stream").agg(F.count(F.lit(1)).alias("m")), "sizes")
        m = sizes.agg(F.max("m")).first()[0]
    if cfg is None:
        cfg = derive(p, n or 1, m or 1, eps, mode, **more)
    if block_requests is None:
        block_requests = min(BLOCK_REQUESTS, max(LEAST_BLOCK, (m or 1) // req.sparkSession.sparkContext.defaultParallelism))
    if plan is None:
        plan = "sequential" if cfg.monotone else "blocks"
    units = sequential(req, cfg) if plan == "sequential" else block_parallel(req, cfg, block_requests)
    return finish(units, sizes, cfg)
