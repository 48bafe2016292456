"""Baselines, measures, uses, operators, streaming, experiments and plans."""

import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from hitcurve import experiments, plans, registry
from hitcurve.functions.config import derive
from hitcurve.operators import apply, approx, baseline, curves, exact, guarantee, ops, ordinal, reuse
from hitcurve.sources import tables, workloads
from hitcurve.storage import discard
from hitcurve.streaming import curve as live
from hitcurve.streaming import queries as streaming

from .test_exact import hits, stream


def test_horizontal_and_vertical_errors(spark):
    req = stream(spark, list(range(20)) * 4)
    c = exact.curve(req, p=5)
    assert guarantee.horizontal(c, c).first()["shift"] == 0
    assert guarantee.vertical(c, c).first()["largest"] == 0
    moved = c.withColumn("hit_rate", F.lit(0.0))
    assert guarantee.vertical(c, moved).first()["largest"] == pytest.approx(0.75)
    assert guarantee.required_eps(c, moved).first()["under"] == pytest.approx(0.0)


def test_division_is_optimal_on_hulls(spark, sf):
    c = exact.curve(workloads.build(spark, sf, "S10"), p=6)
    hull = apply.hull(c).withColumn("hit_rate", F.lit(0.0))
    given = {r["stream"]: r["points"] for r in apply.partition(c, 11).collect()}
    best, _ = apply.partition_exact(hull, 11)
    table = {(r["stream"], r["x"]): r["hits"] for r in hull.collect()}
    assert sum(given.values()) == 11
    assert sum(table[s, k] for s, k in given.items() if k) == pytest.approx(best)


def test_phase_shift_is_seen(spark):
    req = stream(spark, [i % 5 for i in range(200)] + [i % 20 for i in range(200)])
    moved = {r["phase"]: r["moved"] for r in apply.phases(req, 100, 4, 5).collect()}
    assert moved[1] == pytest.approx(0) and moved[3] == pytest.approx(0) and moved[2] > 1


def test_adaptive_points_halve_gaps(spark):
    c = exact.curve(stream(spark, list(range(40)) * 3), w=1)
    got = [r["x"] for r in apply.adaptive_points(c, 4).orderBy("x").collect()]
    assert got[-1] == 40 and len(got) == 4 and 39 in got


def test_multiplicative_witness(spark, sf):
    rows = {r["case"]: r["hits"] for r in apply.multiplicative_witness(workloads.build(spark, sf, "G6a"), workloads.build(spark, sf, "G6b")).collect()}
    assert rows == {"member": 1.0, "fresh": 0.0}


def test_heuristics_are_exact_in_their_limits(spark, sf):
    req = workloads.build(spark, sf, "S1")
    truth = hits(exact.curve(req, w=3, p=5))
    assert hits(baseline.sampled_curve(req, 1.0, 3, 5)) == truth
    assert hits(baseline.coarse_time_curve(req, 1, 3, 5)) == truth


def test_summary_and_knee(spark):
    req = stream(spark, list(range(10)) * 5)
    s = apply.summary(reuse.distance(req)).first()
    assert (s["mean_d"], s["median_d"]) == (10.0, 10.0) and s["cold_share"] == pytest.approx(0.2)
    assert apply.size_for(exact.curve(req, w=1), 0.5).first()["cache_size"] == 10


def test_relational_operators(spark, sf):
    df = spark.createDataFrame([(1, 10), (1, 20)], "k long, t long")
    right = spark.createDataFrame([(1, 5, 1.0), (1, 15, 2.0)], "k long, t long, v double")
    assert [r["v"] for r in ops.asof(df, right, "t", "k", "v").orderBy("t").collect()] == [1.0, 2.0]
    req = stream(spark, workloads.HAND)
    assert ops.reused_blocks(req).count() + ops.cold_blocks(req).count() == 12
    assert {r["kind"]: r["blocks"] for r in ops.phase_sets(req, 6).collect()}["except_back"] == 3


def test_plans_have_no_one_task_exchange(spark, sf):
    req = workloads.build(spark, sf, "S1")
    for df in (reuse.previous(req), curves.histogram(reuse.distance(req), 5)):
        plans.assert_no(df, "Exchange SinglePartition|CartesianProduct|BroadcastNestedLoop")
    with pytest.raises(AssertionError):
        plans.assert_no(req.groupBy().count(), "SinglePartition")
    scan = tables.table(spark, sf, "lineitem").where("l_quantity > 10").select("l_partkey")
    assert "l_extendedprice" not in plans.read_schema(scan)[0] and "l_quantity" in plans.pushed_filters(scan)[0]


def test_streaming_twins_equal_batch(spark, sf):
    assert streaming.curve_matches_batch(spark, sf).where("NOT same").count() == 0
    cfg = streaming.config(spark, sf)
    batch = hits(approx.curve(workloads.build(spark, sf, "S1"), cfg=cfg))
    assert hits(streaming.batch_curve(spark, sf)) == pytest.approx(batch)


def test_micro_batches_of_any_cut_equal_batch(spark, sf):
    req = workloads.build(spark, sf, "S1")
    cfg = derive(5, 15, 1000)
    want = hits(approx.curve(req, cfg=cfg))
    taker = live.BatchCurve(spark, cfg, ["t"], 100)
    for i, (a, b) in enumerate([(0, 1), (1, 333), (333, 340), (340, 1000)]):
        taker(req.where(f"t > {a} AND t <= {b}"), i)
    taker(req, 3)  # the last batch once more: no effect
    assert hits(taker.result()) == pytest.approx(want)


def test_micro_batches_survive_a_lost_driver(spark, sf, tmp_path):
    req = workloads.build(spark, sf, "S1")
    cfg = derive(5, 15, 1000)
    want, name = hits(approx.curve(req, cfg=cfg)), tmp_path.name
    part = lambda a, b: req.where(f"t > {a} AND t <= {b}")
    for i, (a, b) in enumerate([(0, 210), (210, 500)]):
        live.BatchCurve(spark, cfg, ["t"], 100, name)(part(a, b), i)  # every batch by a new driver
    broken = live.BatchCurve(spark, cfg, ["t"], 100, name)
    write = broken._take
    with pytest.raises(RuntimeError):  # killed before the last table is there
        def half(batch, before, into):
            write(batch, before, into)
            discard(spark, f"{broken.root}/{into}/taken")
            raise RuntimeError("killed")

        broken._take = half
        broken(part(500, 777), 2)
    again = live.BatchCurve(spark, cfg, ["t"], 100, name)
    assert again.batches() == [0, 1]
    for i, (a, b) in ((1, (210, 500)), (2, (500, 777)), (3, (777, 1000))):  # the source offers the last batches again
        again(part(a, b), i)
    assert hits(again.result()) == pytest.approx(want)
    assert hits(live.BatchCurve(spark, cfg, ["t"], 100, name).result()) == pytest.approx(want)


def test_streaming_windows_count_distinct_blocks_and_queries_end(spark, sf):
    rows = streaming.distinct_blocks(spark, sf).collect()
    truth = {r[0]: r[1] for r in tables.table(spark, sf, "events").groupBy((F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000) * 3_600_000_000).alias("h")).agg(F.count_distinct("user_id")).collect()}
    assert {r["start_us"]: r["blocks"] for r in rows} == truth  # few users: exact
    streaming.parquet_sink(spark, sf).count()
    streaming.memory_sink(spark, sf).count()
    assert not spark.streams.active


def test_rate_source_streams(spark):
    df = tables.rate_stream(spark)
    assert df.isStreaming and {"timestamp", "value"} <= set(df.columns)


def test_xxhash_is_sparks(spark):
    from hitcurve.functions.hashing import XxHash

    xs = [0, 1, -5, 2**40, 123456789]
    native = [r[0] for r in spark.createDataFrame([(x,) for x in xs], "x long").select(F.shiftrightunsigned(F.xxhash64("x"), 1)).collect()]
    assert XxHash(42).values(xs).tolist() == native


def test_stateful_curve_restarts_from_its_checkpoint(spark, sf, tmp_path):
    cfg = derive(5, 15, 1000)
    events = tables.table(spark, sf, "events").orderBy("event_id")
    source, check, seen = str(tmp_path / "in"), str(tmp_path / "check"), []

    def once():
        rows = spark.readStream.schema(streaming.SCHEMA).parquet(source).select(F.lit("all").alias("stream"), F.col("user_id").alias("block"), "ts", "event_id")
        query = live.curve(rows, cfg, ["ts", "event_id"]).writeStream.outputMode("update").option("checkpointLocation", check).trigger(availableNow=True).foreachBatch(lambda b, i: seen.append(b.toPandas())).start()
        query.awaitTermination()

    for lo, hi in ((0, 400), (400, 1000)):
        events.where(f"event_id >= {lo} AND event_id < {hi}").coalesce(1).write.mode("append").parquet(source)
        once()
    last = max((p for p in seen if len(p)), key=lambda p: p["m"].max())
    want = {r["bucket"]: r["units"] for r in approx.sequential(workloads.build(spark, sf, "S1"), cfg).collect()}
    assert last["m"].max() == 1000 and dict(zip(last["bucket"], last["units"], strict=True)) == want


def test_experiments_show_the_reported_behaviour(spark, sf):
    grown = {(r["method"], r["m"]): r for r in experiments.space_growth(spark, sf, ("S2",)).collect()}
    assert len({r["measured_bytes"] for (k, _), r in grown.items() if k == "stamped"}) == 1
    live = sorted((m, r["live_suffixes"]) for (k, m), r in grown.items() if k == "per_window")
    assert [x for _, x in live] == sorted({x for _, x in live}) and live[-1][1] == 100
    assert max(r["live_suffixes"] for (k, _), r in grown.items() if k == "pruned") < live[-1][1] / 2
    assert len({r["curve_hash"] for r in experiments.blocks(spark, sf, ("S1",)).collect()}) == 1
    both = {r["doubled"]: r["required_eps"] for r in experiments.doubling(spark, sf, ("S2",)).collect()}
    assert max(both.values()) < 0.1
    suffixes = {(r["counts"], r["gap"]): r["live_suffixes"] for r in experiments.pruning(spark, sf).collect()}
    for counts in ("exact", "sketch"):
        own = [v for (c, g), v in sorted(suffixes.items()) if c == counts]
        assert len(own) == 3 and own == sorted(own, reverse=True)
    assert experiments.accuracy(spark, sf, ("S1",), (4,), (0.1, 0.2), range(1, 3)).where("NOT band_ok").count() == 0
    outside = {}
    for r in experiments.failure(spark, sf, ("S1",), (1, 9), range(1, 6)).collect():
        outside.setdefault(r["copies"], []).append(r["outside"])
    assert sum(outside[9]) <= sum(outside[1])
    assert {r["readout"] for r in experiments.readouts(spark, sf, ("S1",)).collect()} == {"max_row", "mean_row", "coverage", "coverage_hash"}
    rows = experiments.baselines(spark, sf, ("S1",)).collect()
    need = {r["method"]: r["required_eps"] for r in rows}
    assert need["exact"] == need["stack"] == need["per_size"] == 0 and need["stamped"] < 0.1 and len(rows) == 14


def test_runs_take_the_stream_once_a_task(spark, sf, monkeypatch):
    import pandas as pd

    monkeypatch.setattr(experiments, "PACKED", 90)
    monkeypatch.setattr(experiments, "RUN_TASKS", 3)
    req = workloads.build(spark, sf, "S1")
    want = [r["block"] for r in req.orderBy("t").collect()]
    dealt = []
    packed = experiments._packed
    monkeypatch.setattr(experiments, "_packed", lambda r: dealt.append(packed(r)) or dealt[-1])
    settings = pd.DataFrame([{"k": k, "name": f"s{k}"} for k in range(20)])
    for shift in (0, 1 << 40):
        one = lambda b, s, shift=shift: {"same": (b.astype(np.int64) - shift).tolist() == want, "at": int(b[s["k"]]) - shift}
        rows = experiments._runs(req.withColumn("block", F.col("block") + shift), settings, one, "same boolean, at long").collect()
        assert sorted((r["k"], r["name"], r["same"], r["at"]) for r in rows) == [(k, f"s{k}", True, want[k]) for k in range(20)]
    assert {r["wide"] for r in dealt[0].collect()} == {False} and {r["wide"] for r in dealt[1].collect()} == {True}


def test_entry_and_registry(spark):
    assert __spark_entry__.entry(spark).count() == 10
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
    assert len(registry.queries()) > 150


def test_dense_time_over_many_streams(spark):
    df = spark.createDataFrame([(f"s{i % 7}", i) for i in range(100)], "s string, o long")
    rows = ordinal.dense_time(df, ["o"], ["s"]).collect()
    assert sorted((r["s"], r["o"], r["t"]) for r in rows) == sorted((f"s{i % 7}", i, i // 7 + 1) for i in range(100))


def test_reordering_releases_in_order_and_drops_late_rows(spark, tmp_path):
    source, rng = str(tmp_path / "in"), random.Random(3)
    minutes = list(range(5, 600, 5))
    parts = [minutes[:40], minutes[40:80], minutes[80:], [3000], [6000], [1], [9000]]
    for i, part in enumerate(parts):
        rng.shuffle(part)
        df = spark.createDataFrame([(m, m * 60, 7, "all") for m in part], "event_id long, s long, block long, stream string")
        df.select("event_id", F.timestamp_seconds("s").alias("ts"), "block", "stream").coalesce(1).write.parquet(f"{source}/{i}")
        time.sleep(1.1)  # files are taken by age
    seen = []
    sdf = spark.readStream.schema("event_id long, ts timestamp, block long, stream string").option("maxFilesPerTrigger", 1).parquet(f"{source}/*").withWatermark("ts", "60 minutes")
    writer = live.reorder(sdf).writeStream.outputMode("append").option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True)
    query = writer.foreachBatch(lambda b, i: seen.append([(r["event_id"], r["late"]) for r in b.orderBy("ts").collect()])).start()
    query.awaitTermination()
    released = [x for batch in seen for x, late in batch if not late]
    assert released[: len(minutes)] == sorted(minutes)
    assert released == sorted(released) and 1 not in released


def test_jobs_on_given_tables_match_their_sql(spark):
    import duckdb

    sf = "/root/testdata/sf0.01"
    for name, table in (("curve_exact_G7", "customer"), ("sweep_log_G7", "nation"), ("op_literal", "part"), ("space_table", "events"), ("experiment_bounds_table", "orders")):
        con = duckdb.connect()
        for t in ("customer", "nation", "part", "events", "orders"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
        made = registry.queries()[name](spark, sf)
        want = con.execute(registry.oracle_sql()[name]).fetchall()
        assert table in registry.oracle_sql()[name]
        assert sorted(tuple(r) for r in made.collect()) == sorted(want), name
