"""Experiments over the workloads: what each parameter does to error, space and time."""

from __future__ import annotations

import math
import re
import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hitcurve import plans
from hitcurve.functions import config, f0, space
from hitcurve.operators import approx, baseline, curves, exact, guarantee, lru, suffix, sweep
from hitcurve.sources import sinks, tables, workloads
from hitcurve.storage import materialise, shared_path

#: requests of a row of a packed stream, and tasks that runs over one stream are dealt to
PACKED, RUN_TASKS = 1 << 16, 8
ERRORS = "over double, under double, required_eps double, vertical double, horizontal double, overflow double, band_ok boolean, bytes long, live_suffixes long, queries long, inserts long, seconds double"


def _stream(spark: SparkSession, sf_dir: str, wid: str) -> tuple[DataFrame, int, int]:
    req = materialise(workloads.build(spark, sf_dir, wid), "stream")
    n, m = curves.request_count(req).agg(F.max("n"), F.max("m")).first()
    return req, n, m


def _packed(req: DataFrame) -> DataFrame:
    """(part, blocks): the blocks of a stream in order, PACKED requests a row, in 4 bytes each where they fit."""

    def pack(pdf):
        blocks = pdf.sort_values("t")["block"].to_numpy(np.int64)
        narrow = len(blocks) and -(1 << 31) <= blocks.min() and blocks.max() < 1 << 31
        return pd.DataFrame({"part": [pdf["part"].iloc[0]], "wide": [not narrow], "blocks": [blocks.astype(np.int32 if narrow else np.int64).tobytes()]})

    return req.select(F.floor((F.col("t") - 1) / PACKED).alias("part"), "t", "block").groupBy("part").applyInPandas(pack, "part long, wide boolean, blocks binary")


def _runs(req: DataFrame, settings: pd.DataFrame, one, fields: str = ERRORS) -> DataFrame:
    """Run one(blocks, setting) for each row of settings, in at most RUN_TASKS tasks, each of which takes the packed stream once for all its settings.

    The runs are done at once and their results stored, so that the stream's copies for
    one call are gone before the next.
    """
    spark, names = req.sparkSession, list(settings.columns)
    asked = spark.createDataFrame(settings)
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in asked.schema) + ", " + fields
    tasks = min(len(settings), RUN_TASKS)
    rows = [[dict(zip(names, r, strict=True)) for r in settings.iloc[k::tasks].itertuples(index=False, name=None)] for k in range(tasks)]

    def run(batches):
        held: dict = {}
        for pdf in batches:
            for k, wide, blocks in zip(pdf["task"], pdf["wide"], pdf["blocks"], strict=True):
                held.setdefault(int(k), []).append(np.frombuffer(blocks, np.int64 if wide else np.int32))
        for k in sorted(held):
            blocks = np.concatenate(held.pop(k))
            for setting in rows[k]:
                yield pd.DataFrame([setting | one(blocks, setting)])

    dealt = _packed(req).withColumn("task", F.explode(F.array(*[F.lit(k) for k in range(tasks)])))
    # as many partitions as tasks, which adaptive execution leaves as they are
    return materialise(dealt.repartitionById(tasks, "task").sortWithinPartitions("part").mapInPandas(run, schema), "runs")


def _errors(hist: np.ndarray, truth: np.ndarray, m: int, w: int, inner_w: int, eps: float = 0.1) -> dict:
    """Errors of a histogram (millionths, inner points) against exact hits at 1..p."""
    inner = np.cumsum(hist[:-1]) / suffix.UNIT / m
    points = np.arange(1, len(truth) + 1)
    c_hat = inner[np.minimum(len(inner) - 1, points * w // inner_w)]
    c = truth / m
    before = np.r_[0.0, c[:-1]]
    over, under = float((c_hat - c).max()), float((before - c_hat).max())
    low, high = np.r_[0.0, c], np.r_[c, np.inf]  # exact values at either end of steps 0..p
    shifts = [min((max(0, at - x, x - at - 1) for at in range(len(low)) if low[at] - 1e-9 <= v <= high[at] + 1e-9), default=len(c)) for x, v in zip(points, c_hat, strict=True)]
    required = max(over, under, 0.0)
    return {"over": over, "under": under, "required_eps": required, "vertical": float(np.abs(c_hat - c).max()), "horizontal": float(max(shifts)), "overflow": float(hist[-1] / suffix.UNIT), "band_ok": required <= eps + 1e-9}


def _truth(req: DataFrame, p: int, w: int) -> np.ndarray:
    return np.array([r[0] for r in exact.curve(req, p=p, w=w).orderBy("x").select("hits").collect()])


def _measured(store, began: float) -> dict:
    found = space.measured(store)
    return {"bytes": found["bytes"], "live_suffixes": found["live_suffixes"], "queries": found["queries"], "inserts": found["inserts"], "seconds": time.perf_counter() - began}


def _stamped(blocks: np.ndarray, cfg: config.CurveConfig, truth: np.ndarray) -> dict:
    began = time.perf_counter()
    store = approx.matrix(cfg)
    hist = sweep.replay(blocks, 1, store, cfg.inner_w, cfg.inner_p)
    return _errors(hist, truth, len(blocks), cfg.w, cfg.inner_w, cfg.eps) | _measured(store, began)


def _swept(blocks: np.ndarray, store, w: int, p: int, truth: np.ndarray, eps: float = 0.1) -> dict:
    began = time.perf_counter()
    hist = sweep.sweep(blocks, store, w, p)
    return _errors(hist, truth, len(blocks), w, w, eps) | _measured(store, began)


def _together(parts: list[DataFrame]) -> DataFrame:
    whole = parts[0]
    for part in parts[1:]:
        whole = whole.unionByName(part)
    return whole


def accuracy(spark: SparkSession, sf_dir: str, wids=("S1", "S5"), ps=(4, 10, 24), epss=(0.05, 0.1, 0.2), seeds=range(1, 21)) -> DataFrame:
    """Errors of the main method by points, eps and seed, against the true curve; columns and copies follow eps."""
    parts = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        for p in ps:
            truth = _truth(req, p, config.even_width(n, p))
            settings = pd.DataFrame([{"workload": wid, "p": p, "eps": e, "seed": s} for e in epss for s in seeds])
            parts.append(_runs(req, settings, lambda b, s, p=p, n=n, m=m, truth=truth: _stamped(b, config.derive(p, n, m, s["eps"], seed=int(s["seed"])), truth)))
    return _together(parts).select("workload", "p", "eps", "seed", "required_eps", "vertical", "horizontal", "band_ok")


def columns(spark: SparkSession, sf_dir: str, wids=("S1", "S5"), ks=(64, 256, 1024, 4096, 16384), p: int = 10) -> DataFrame:
    """Required error, overflow and falling estimates by matrix columns, one copy, no doubling, estimates not clipped."""
    parts = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        w = math.ceil(n / p)
        truth = _truth(req, p, w)

        def one(blocks: np.ndarray, s, n=n, m=m, w=w, truth=truth) -> dict:
            cfg = config.derive(p, n, m, columns=int(s["columns"]), double_points=False, clip_to=None)
            store = approx.matrix(cfg)
            hist = sweep.replay(blocks, 1, store, w, p)
            found = _errors(hist, truth, len(blocks), w, w)
            return {"required_eps": found["required_eps"], "overflow": found["overflow"], "nonmonotone": store.drops}

        parts.append(_runs(req, pd.DataFrame({"workload": wid, "columns": list(ks)}), one, "required_eps double, overflow double, nonmonotone long"))
    return _together(parts)


def doubling(spark: SparkSession, sf_dir: str, wids=("S1", "S2", "S3", "S4", "S5"), p: int = 10) -> DataFrame:
    """Required error against the true curve with and without doubled points."""
    parts = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        w = config.even_width(n, p)
        truth = _truth(req, p, w)
        parts.append(_runs(req, pd.DataFrame({"workload": wid, "doubled": [0, 1]}), lambda b, s, n=n, m=m, w=w, truth=truth: _stamped(b, config.derive(p, n, m, double_points=bool(s["doubled"]), w=w), truth)))
    return _together(parts)


def _suffix_ratios(store, blocks: np.ndarray, w: int) -> np.ndarray:
    """Estimates over true counts of the store's suffixes at the end of the stream."""
    starts = {n: (n - 1) * w for n in store.names}
    seen: set = set()
    truth, at = {}, len(blocks)
    for n in sorted(starts, reverse=True):
        seen.update(blocks[starts[n] : at].tolist())
        at = starts[n]
        truth[n] = len(seen)
    return store.counts() / np.array([truth[n] for n in store.names])


def failure(spark: SparkSession, sf_dir: str, wids=("S1", "S5"), copies=(1, 3, 5, 9), seeds=range(1, 21), k: int = 256, p: int = 10, alpha: float = 0.1) -> DataFrame:
    """Share of suffix counts at the end of the stream outside 1 + alpha of the truth, by copies, over seeds."""
    parts = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        w = math.ceil(n / p)

        def one(blocks: np.ndarray, s, n=n, m=m, w=w) -> dict:
            cfg = config.derive(p, n, m, columns=k, copies=int(s["copies"]), seed=int(s["seed"]), double_points=False, clip_to=None)
            store = approx.matrix(cfg)
            sweep.replay(blocks, 1, store, w, p)
            return {"outside": float((np.abs(_suffix_ratios(store, blocks, w) - 1) > alpha).mean())}

        parts.append(_runs(req, pd.DataFrame([{"workload": wid, "copies": c, "seed": s} for c in copies for s in seeds]), one, "outside double"))
    return _together(parts)


def readouts(spark: SparkSession, sf_dir: str, wids=("S1", "S5"), k: int = 512, p: int = 10) -> DataFrame:
    """Ratios of each read-out to the true counts, over all suffixes of a stream at its end, and over growing sets of the part keys; the required error where a read-out runs in the sweep."""
    parts = []
    for wid in (*wids, "part"):
        if wid == "part":
            keys = tables.table(spark, sf_dir, "part", ["p_partkey"]).select(F.lit("all").alias("stream"), F.col("p_partkey").cast("long").alias("t"), F.col("p_partkey").cast("long").alias("block"))
            req, n, m = materialise(keys, "keys"), keys.count(), keys.count()
        else:
            req, n, m = _stream(spark, sf_dir, wid)
        w = config.even_width(n, p)
        truth = _truth(req, p, w) if wid != "part" else None

        def one(blocks: np.ndarray, s, n=n, m=m, w=w, truth=truth) -> dict:
            read = s["readout"]
            made, seen, ratios = f0.BitMatrix(config.rows_for(n) + 4, k, read), set(), []
            for start in range((len(blocks) - 1) // w * w, -1, -w):  # suffixes, newest first
                part = blocks[start : start + w]
                made.insert_many(part)
                seen.update(part.tolist())
                ratios.append(made.query() / len(seen))
            required = None
            if truth is not None and read.startswith("coverage"):
                required = _stamped(blocks, config.derive(p, n, m, columns=k, readout=read), truth)["required_eps"]
            low, middle, high = np.quantile(ratios, [0.05, 0.5, 0.95])
            return {"ratio_05": low, "ratio_50": middle, "ratio_95": high, "required_eps": required}

        parts.append(_runs(req, pd.DataFrame({"workload": wid, "readout": list(f0.READOUTS)}), one, "ratio_05 double, ratio_50 double, ratio_95 double, required_eps double"))
    return _together(parts)


def pruning(spark: SparkSession, sf_dir: str, wid: str = "S1", p: int = 10, eps: float = 0.1) -> DataFrame:
    """Live suffixes and required error with gaps 0, eps w and w, of exact counts and of estimators with their own hashes."""
    req, n, m = _stream(spark, sf_dir, wid)
    w = math.ceil(n / p)
    truth = _truth(req, p, w)
    make = {"exact": lambda gap: suffix.ExactSuffixes(w, gap), "sketch": lambda gap: suffix.EstimatorBank(w, config.rows_for(n), 1024, gap=gap)}
    settings = pd.DataFrame([{"counts": c, "gap": g} for c in make for g in (0.0, eps * w, float(w))])
    return _runs(req, settings, lambda b, s: _swept(b, make[s["counts"]](s["gap"]), w, p, truth)).select("counts", "gap", "live_suffixes", "required_eps", "bytes", "seconds")


def space_growth(spark: SparkSession, sf_dir: str, wids=("S2", "S3"), p: int = 10) -> DataFrame:
    """Formula bits and what stores measure as a stream grows: with its blocks fixed (S2) the matrix stays and a list of windows grows."""
    parts = []
    for wid in wids:
        req, n, _ = _stream(spark, sf_dir, wid)
        w = math.ceil(n / p)

        def one(blocks: np.ndarray, s, n=n, w=w) -> dict:
            part = blocks[: max(w, int(len(blocks) * s["part"]))]
            cfg, began = config.derive(p, n, len(part), double_points=False), time.perf_counter()
            if s["method"] == "stamped":
                store = approx.matrix(cfg)
                sweep.replay(part, 1, store, w, p)
            else:
                store = {"log": lambda: suffix.LogSuffix(w), "per_window": lambda: suffix.EstimatorBank(w, cfg.rows, 64), "pruned": lambda: suffix.EstimatorBank(w, cfg.rows, 64, gap=float(w))}[s["method"]]()
                last = sweep.last_places(part)
                for at in range(0, len(part), w):
                    now = part[at : at + w]
                    if s["method"] == "log":
                        store.log.extend(now.tolist())
                        continue
                    store.open(at + 1)
                    store.first_seen(now, last[at : at + w])
                    if store.gap is not None and len(now) == w:
                        store.compact()
            found = _measured(store, began)
            return {"m": len(part), "n": n, "formula_bits": float(space.bits(s["method"], p, 0.1, n, len(part))), "measured_bytes": found["bytes"], "live_suffixes": found["live_suffixes"], "queries": found["queries"], "inserts": found["inserts"]}

        settings = pd.DataFrame([{"workload": wid, "method": k, "part": x} for k in ("stamped", "per_window", "pruned", "log") for x in (0.1, 0.3, 1.0)])
        parts.append(_runs(req, settings, one, "m long, n long, formula_bits double, measured_bytes long, live_suffixes long, queries long, inserts long"))
    return _together(parts)


def baselines(spark: SparkSession, sf_dir: str, wids=("S1", "S2", "S5", "S8"), p: int = 10, columns: int = 1024) -> DataFrame:
    """(workload, method, bytes, required_eps, seconds): the main method and all baselines; counters of a whole stream give no curve.

    Estimators share the matrix's columns, the sample takes as many blocks as its bytes hold at 16 a block.
    """
    rows = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        # many small streams count as one here
        w, rows_of = config.even_width(n, p), config.rows_for(n)
        sizes = curves.request_count(req)
        truth = materialise(exact.curve(req, p=p, w=w), "truth")
        state = columns * rows_of * 4
        rate = min(1.0, max(0.05, state / 16 / max(n, 1)))
        by_sweep = lambda make: curves.from_histogram(sweep.run(req, make, w, p), sizes, w, p)
        bank = lambda gap=None: (lambda: suffix.EstimatorBank(w, rows_of, columns, gap=gap))
        made = {
            "stamped": (state, lambda: approx.curve(req, cfg=config.derive(p, n, m, columns=columns))),
            "exact": (16 * n, lambda: exact.curve(req, p=p, w=w)),
            "stack": (8 * n, lambda: curves.from_histogram(curves.histogram(lru.stack_positions(req).withColumnRenamed("position", "d"), w), sizes, w, p)),
            "per_size": (8 * n * p, lambda: lru.simulate(req, [w * x for x in range(1, p + 1)]).select("stream", (F.col("k") / w).cast("int").alias("x"), (F.col("hits") / F.col("m")).alias("hit_rate"))),
            "windowed": (8 * m, lambda: curves.from_histogram(sweep.exact_windowed(req, w, p), sizes, w, p)),
            "per_window": (math.ceil(m / w) * columns, lambda: by_sweep(bank())),
            "pruned": (int(p / 0.1) * columns, lambda: by_sweep(bank(0.1 * w))),
            "sampled": (int(16 * rate * n), lambda: baseline.sampled_curve(req, rate, w, p)),
            "reuse_time": (8 * m, lambda: baseline.reuse_time_curve(req, w, p)),
            "coarse_time": (16 * n, lambda: baseline.coarse_time_curve(req, w, w, p)),
        }
        for name, (size, make) in made.items():
            began = time.perf_counter()
            need = guarantee.required_eps(truth, make()).agg(F.max("required_eps")).first()[0]
            rows.append((wid, name, size, need, time.perf_counter() - began))
        for kind in ("approx", "hll", "theta"):
            began = time.perf_counter()
            f0.native(req, kind).collect()
            rows.append((wid, f"counter_{kind}", 1 << 14, None, time.perf_counter() - began))
        began = time.perf_counter()
        suffix.suffix_estimates(suffix.stamped_cells(req, w, columns, rows_of), columns).where(F.col("win") >= math.ceil(m / w) // 2).agg(F.max("x")).collect()
        rows.append((wid, "sliding_counter", state, None, time.perf_counter() - began))
    return spark.createDataFrame(rows, "workload string, method string, bytes long, required_eps double, seconds double")


def timing(spark: SparkSession, sf_dir: str, wid: str = "S1", p: int = 10) -> DataFrame:
    """Seconds, requests a second, exchanges and scans of each method, end to end; the main method with as many time blocks as it may use cores."""
    req, n, m = _stream(spark, sf_dir, wid)
    w = config.even_width(n, p)
    bank = lambda gap=None: (lambda: suffix.EstimatorBank(w, config.rows_for(n), 256, gap=gap))
    made = {
        ("exact_fanout", 0): lambda: exact.curve(req, p=p, w=w, method="fanout"), ("exact_merge", 0): lambda: exact.curve(req, p=p, w=w, method="block_merge"), ("exact_tree", 1): lambda: exact.curve(req, p=p, w=w, method="tree"),
        ("windowed", 0): lambda: sweep.exact_windowed(req, w, p), ("per_window", 1): lambda: sweep.run(req, bank(), w, p), ("pruned", 1): lambda: sweep.run(req, bank(0.1 * w), w, p),
        ("stamped_sequential", 1): lambda: approx.curve(req, p=p, n=n, plan="sequential"), ("simulate", 1): lambda: lru.simulate(req, [w * x for x in range(1, p + 1)]),
    } | {("stamped_blocks", c): lambda c=c: approx.curve(req, p=p, n=n, block_requests=max(w, -(-m // c))) for c in (1, 2, 4)}
    rows = []
    for (name, cores), make in made.items():
        began = time.perf_counter()
        df = make()
        df.collect()
        took = time.perf_counter() - began
        text = plans.text(df)
        rows.append((name, cores, m, took, m / took, len(re.findall(r"\bExchange\b", text)), len(re.findall(r"\bFileScan\b|\bScan parquet\b", text))))
    return spark.createDataFrame(rows, "method string, cores int, m long, seconds double, requests_per_s double, exchanges int, scans int")


def blocks(spark: SparkSession, sf_dir: str, wids=("S1", "S3"), counts=(1, 2, 7, 64)) -> DataFrame:
    """(workload, blocks, curve_hash): the same curve for any number of time blocks."""
    parts = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        for c in counts:
            digest = F.sum(F.xxhash64("x", F.round("hits", 6)).cast("decimal(38,0)")).cast("string")
            parts.append(approx.curve(req, p=10, n=n, block_requests=math.ceil(m / c)).agg(digest.alias("curve_hash")).select(F.lit(wid).alias("workload"), F.lit(c).alias("blocks"), "curve_hash"))
    return _together(parts)


def hash_independence(spark: SparkSession, sf_dir: str, wids=("S1", "S4"), degrees=(0, 2, 4, 8), p: int = 10) -> DataFrame:
    """Required error and ratios of suffix counts by the independence of the hashes; degree 0 is XXH64."""
    parts = []
    for wid in wids:
        req, n, m = _stream(spark, sf_dir, wid)
        w = config.even_width(n, p)
        truth = _truth(req, p, w)

        def one(blocks: np.ndarray, s, n=n, m=m, truth=truth) -> dict:
            cfg = config.derive(p, n, m, degree=int(s["degree"]))
            store = approx.matrix(cfg)
            hist = sweep.replay(blocks, 1, store, cfg.inner_w, cfg.inner_p)
            low, middle, high = np.quantile(_suffix_ratios(store, blocks, cfg.inner_w), [0.05, 0.5, 0.95])
            return {"required_eps": _errors(hist, truth, len(blocks), cfg.w, cfg.inner_w)["required_eps"], "ratio_05": low, "ratio_50": middle, "ratio_95": high}

        parts.append(_runs(req, pd.DataFrame({"workload": wid, "degree": list(degrees)}), one, "required_eps double, ratio_05 double, ratio_50 double, ratio_95 double"))
    return _together(parts)


def measured_sizes(spark: SparkSession, sf_dir: str, wid: str) -> tuple[int, int]:
    """(blocks, requests) of a stream of one column, by Spark."""
    name, block, _, _ = workloads.COLUMN_STREAMS[wid]
    return tuple(tables.table(spark, sf_dir, name, [block]).agg(F.count_distinct(block), F.count(F.lit(1))).first())


def bounds_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The formulas at the sizes of S1 and S5."""
    sizes = [measured_sizes(spark, sf_dir, wid) for wid in ("S1", "S5")]
    return space.table(spark, [(p, e, n, m) for p in (4, 10, 24) for e in (0.05, 0.1, 0.2) for n, m in sizes]).withColumn("bits", F.round("bits", 2))


def file_round_trip(spark: SparkSession, sf_dir: str, fmt: str) -> DataFrame:
    path = shared_path(spark, f"events-{fmt}")
    rows = tables.table(spark, sf_dir, "events", ["event_id", "user_id", "event_type"])
    sinks.write_curve(rows, path, fmt, by=None)
    return tables.files(spark, path, fmt, rows.schema)


def curve_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "curve")
    sinks.write_curve(exact.curve(workloads.build(spark, sf_dir, "S10"), p=10), path)
    return spark.read.parquet(path).select("stream", "x", "hits")


def sketch_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of two halves of the stream, saved, loaded and merged."""
    req, _, m = _stream(spark, sf_dir, "S1")
    halves = []
    for part in (F.col("t") <= m // 2, F.col("t") > m // 2):
        path = shared_path(spark, "cells")
        suffix.save(suffix.stamped_cells(req.where(part), 15, 64, 16), path)
        halves.append(suffix.load(spark, path))
    return suffix.merge(*halves)


ALL = {
    "accuracy": accuracy, "columns": columns, "doubling": doubling, "failure": failure, "readouts": readouts, "pruning": pruning, "space_growth": space_growth,
    "baselines": baselines, "time": timing, "blocks": blocks, "hash_independence": hash_independence, "bounds_table": bounds_table,
}
