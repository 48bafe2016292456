"""Single-pass curves over streams, and what feeds them."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from hitcurve.functions.config import CurveConfig
from hitcurve.operators import approx
from hitcurve.operators.ordinal import dense_time
from hitcurve.operators.suffix import merge, stamped_cells
from hitcurve.operators.sweep import replay
from hitcurve.storage import children, discard, materialise, shared_folder, shared_path

STATE = "packed binary"
PROGRESS = "stream string, m long, bucket int, units long"
RELEASED = "stream string, event_id long, block long, ts timestamp, late boolean"


def prepare(sdf: DataFrame, delay: str, dedup: list[str] | None = None) -> DataFrame:
    """Times with a zone, a watermark, and without repeats inside it."""
    timed = sdf.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return timed.dropDuplicatesWithinWatermark(dedup) if dedup else timed


def windowed(sdf: DataFrame, kind: str, size: str, slide: str | None = None, by: list[str] | None = None, distinct: str | None = None) -> DataFrame:
    """Requests of tumbling, sliding or session windows and, of a column named by distinct, approximately its distinct values (blocks)."""
    slot = F.session_window("ts", size) if kind == "session" else F.window("ts", size, slide if kind == "sliding" else None)
    return sdf.groupBy(slot.alias("slot"), *(by or [])).agg(F.count(F.lit(1)).alias("requests"), *([F.approx_count_distinct(distinct, 0.02).alias("blocks")] if distinct else []))


def curve(requests: DataFrame, cfg: CurveConfig, order: list[str]) -> DataFrame:
    """(stream, m, bucket, units) after each trigger: one pass with state of fixed size for each stream.

    State is the stamped matrix, the masses and the count of requests; requests of a
    trigger are taken in `order`, which must not go back behind earlier triggers.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(order)
        stamps, hist, m = pickle.loads(state.get[0]) if state.exists else (None, np.zeros(cfg.inner_p + 2, np.int64), 0)
        store = approx.matrix(cfg, stamps, len(rows) // cfg.inner_w + 2)
        hist = hist + replay(rows["block"].to_numpy(np.int64), m + 1, store, cfg.inner_w, cfg.inner_p)
        m += len(rows)
        state.update((pickle.dumps((store.stamps, hist, m)),))
        yield pd.DataFrame({"stream": key[0], "m": m, "bucket": np.arange(len(hist), dtype=np.int32), "units": hist})

    return requests.groupBy("stream").applyInPandasWithState(step, PROGRESS, STATE, "update", GroupStateTimeout.NoTimeout)


def reorder(requests: DataFrame) -> DataFrame:
    """Hold requests (stream, event_id, block, ts with a watermark) until the watermark passes them, then release them in order.

    Rows behind the watermark are dropped and counted by Spark (numRowsDroppedByWatermark of
    the query's progress); what else arrives behind a released request is released at once,
    marked late.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held, released = pickle.loads(state.get[0]) if state.exists else (None, None)
        parts = [held] if held is not None else []
        if not state.hasTimedOut:
            parts += list(frames)
        rows = pd.concat(parts) if parts else pd.DataFrame({"event_id": [], "block": [], "ts": []})
        mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        late = (rows["ts"] <= released) if released is not None else pd.Series(False, index=rows.index)
        ready = late | (rows["ts"] <= mark)
        out = rows[ready].assign(stream=key[0], late=late[ready]).sort_values(["ts", "event_id"])
        rest = rows[~ready]
        done = out.loc[~out["late"], "ts"].max() if len(out) and (~out["late"]).any() else None
        released = done if released is None or (done is not None and done > released) else released
        state.update((pickle.dumps((rest, released)),))
        if len(rest):
            state.setTimeoutTimestamp(int(rest["ts"].min().timestamp() * 1000) + 1 if rest["ts"].min() > mark else state.getCurrentWatermarkMs() + 1)
        yield out[["stream", "event_id", "block", "ts", "late"]]

    return requests.groupBy("stream").applyInPandasWithState(step, RELEASED, STATE, "append", GroupStateTimeout.EventTimeTimeout)


class BatchCurve:
    """A hot stream by micro-batches, each in parallel time blocks, with carried cells and masses.

    All state lies in tables of the shared folder, under the curve's name and the batch's
    id, and refers only to the batch before: cells, masses, the requests of an unfinished
    window, which wait for the next batch, and, written last, the requests taken of each
    stream. A batch without that last table is as if it had not run, so one that is run
    again gives the same, and a new driver goes on from the last whole batch if it names
    the same curve. The tables of the last two batches are kept.
    """

    TAKEN = "stream string, m long"

    def __init__(self, spark, cfg: CurveConfig, order: list[str], block_requests: int = approx.BLOCK_REQUESTS, name: str | None = None) -> None:
        self.spark, self.cfg, self.order, self.block_requests = spark, cfg, order, block_requests
        self.root = f"{shared_folder(spark)}/curve-{name}" if name else shared_path(spark, "curve")
        self.keys = [f"__o{i}" for i in range(len(order))]

    def batches(self) -> list[int]:
        """Ids of whole batches, in order."""
        found = [int(x.removeprefix("batch-")) for x in children(self.spark, self.root) if x.startswith("batch-")]
        return sorted(i for i in found if "_SUCCESS" in children(self.spark, f"{self.root}/batch-{i}/taken"))

    def _table(self, batch: int, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/batch-{batch}/{name}")

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        whole = self.batches()
        if whole and batch_id <= whole[-1]:
            return
        self._take(batch, whole[-1] if whole else None, f"batch-{batch_id}")
        for old in whole[:-1]:
            discard(self.spark, f"{self.root}/batch-{old}")

    def _take(self, batch: DataFrame | None, before: int | None, into: str) -> None:
        """Write the state after a batch, or, without one, after the last window's end."""
        w, spark = self.cfg.inner_w, self.spark
        rows = None
        if before is not None:
            rows = self._table(before, "rest").withColumn("__late", F.lit(0))
        if batch is not None:
            fresh = batch.select("stream", "block", *[F.col(c).alias(k) for c, k in zip(self.order, self.keys, strict=True)], F.lit(1).alias("__late"))
            rows = fresh if rows is None else rows.unionByName(fresh)
        done = spark.createDataFrame([], self.TAKEN) if before is None else self._table(before, "taken")
        timed = dense_time(rows, ["__late", *self.keys], ["stream"]).join(done.withColumnRenamed("m", "done"), "stream", "left").withColumn("t", F.col("t") + F.coalesce("done", F.lit(0)))
        timed = materialise(timed, "micro-batch")
        top = timed.groupBy("stream").agg(F.max("t").alias("top"))
        whole = F.lit(True) if batch is None else F.col("t") <= F.floor(F.col("top") / w) * w
        cut = timed.join(top, "stream")
        ready = cut.where(whole).select("stream", "t", "block")
        cfg, cells_before = self.cfg, None if before is None else self._table(before, "cells")
        cells = stamped_cells(ready, w, cfg.columns, cfg.rows, cfg.copies, cfg.seed, cfg.degree, cfg.readout)
        units = approx.block_parallel(ready, cfg, self.block_requests, cells_before)
        if before is not None:
            cells = merge(cells_before, cells)
            units = self._table(before, "units").unionByName(units).groupBy("stream", "bucket").agg(F.sum("units").alias("units"))
        taken = done.unionByName(ready.groupBy("stream").agg(F.max("t").alias("m"))).groupBy("stream").agg(F.max("m").alias("m"))
        for name, df in (("units", units), ("cells", cells), ("rest", cut.where(~whole).select("stream", "block", *self.keys)), ("taken", taken)):
            df.write.mode("overwrite").parquet(f"{self.root}/{into}/{name}")

    def result(self) -> DataFrame:
        """The curve of all requests so far, the unfinished window's among them; the state stays as it is."""
        whole = self.batches()
        if not whole:
            return approx.finish(self.spark.createDataFrame([], approx.FIXED), self.spark.createDataFrame([], self.TAKEN), self.cfg)
        self._take(None, whole[-1], "end")
        read = lambda name: self.spark.read.parquet(f"{self.root}/end/{name}")
        return approx.finish(read("units"), read("taken"), self.cfg)


def enrich(sdf: DataFrame, dim: DataFrame, on: str) -> DataFrame:
    return sdf.join(dim, on)


def pair(a: DataFrame, b: DataFrame, key: str, seconds: int) -> DataFrame:
    """Rows of two watermarked streams with one key, b after a by at most so many seconds."""
    left, right = a.select(key, F.col("event_id").alias("a"), F.col("ts").alias("ta")), b.select(F.col(key).alias("__key"), F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    cond = F.expr(f"{key} = __key AND tb > ta AND tb <= ta + INTERVAL {int(seconds)} SECONDS")
    return left.join(right, cond).select(key, "a", "b")
