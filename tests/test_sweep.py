"""Suffix stores and the sweep: invariants, error bands, equalities, estimators."""

import dataclasses
import math
import random
import time

import numpy as np
import pytest

from hitcurve import plans
from hitcurve.functions import config, f0, hashing, space
from hitcurve.operators import approx, curves, exact, guarantee, lru, suffix, sweep
from hitcurve.operators.suffix import UNIT
from hitcurve.sources import workloads

from .test_exact import brute_distances, hits, stream


def random_streams(count, seed=1):
    rng = random.Random(seed)
    for _ in range(count):
        n = rng.randint(1, 12)
        yield [min(rng.randint(1, n), rng.randint(1, n)) for _ in range(rng.randint(1, 80))], rng.randint(1, 5)


def exact_hits(blocks, w, p):
    d = brute_distances(blocks)
    return np.array([sum(x is not None and x <= k * w for x in d) for k in range(p + 2)])


def windowed_hits(blocks, w, p):
    h = np.zeros(p + 1)
    for t, b in enumerate(blocks):
        r = next((s for s in range(t - 1, -1, -1) if blocks[s] == b), None)
        if r is not None:
            x = math.ceil(len(set(blocks[r // w * w : t])) / w)
            h[x:] += 1
    return h


def test_trivial_store_and_band():
    for blocks, w in random_streams(60):
        p = math.ceil(len(set(blocks)) / w)
        seen = []

        def look(t, before, after, blocks=blocks, w=w, seen=seen):
            assert after.tolist() == [len(set(blocks[i * w : t])) for i in range(math.ceil(t / w))]
            seen.append(t)

        hist = sweep.sweep(blocks, suffix.LogSuffix(w), w, p, look)
        got, c = np.cumsum(hist)[:-1] / UNIT, exact_hits(blocks, w, p)
        assert len(seen) == len(blocks)
        assert (got == windowed_hits(blocks, w, p)).all()
        assert all(c[x - 1] <= got[x] <= c[x] for x in range(1, p + 1))
        assert hist.sum() / UNIT == len(blocks) - len(set(blocks))  # mass: all reuses


def test_pruned_stores_keep_the_band():
    for blocks, w in random_streams(60, 2):
        p = math.ceil(len(set(blocks)) / w)
        store = suffix.PrunedEstimators(w, w)
        got, c = np.cumsum(sweep.sweep(blocks, store, w, p))[:-1] / UNIT, exact_hits(blocks, w, p)
        assert all(c[x - 1] <= got[x] <= c[x] for x in range(1, p + 1))
        assert store.most_live <= 2 * p + 3


@pytest.mark.parametrize("eps", [0.1, 0.3])
def test_estimates_within_one_plus_alpha_stay_in_the_band(eps):
    for i, (blocks, w) in enumerate(random_streams(60, 3)):
        p = math.ceil(len(set(blocks)) / w)
        a = config.alpha(p, eps)
        store = suffix.EstimatorPerWindow(w, lambda i=i, a=a: f0.NoisyCount(a, i))
        hist = sweep.sweep(blocks, store, w, p)
        got, c, m = np.cumsum(hist)[:-1] / UNIT, exact_hits(blocks, w, p), len(blocks)
        assert all(c[x - 1] - eps * m - 1e-6 <= got[x] <= c[x] + eps * m + 1e-6 for x in range(1, p + 1))


def test_a_bank_equals_its_estimators_one_by_one():
    rng = random.Random(13)
    blocks, w = [rng.randint(0, 80) for _ in range(150)], 10
    bank = suffix.EstimatorBank(w, 12, 32, seed=5)
    seeds = iter(range(5, 100))
    singles = suffix.EstimatorPerWindow(w, lambda: f0.BitMatrix(12, 32, seed=next(seeds)))
    for t, b in enumerate(blocks, 1):
        bank.register(t, b)
        singles.register(t, b)
        assert bank.counts() == pytest.approx(singles.counts())
    assert bank.inserts == singles.inserts
    pruned = suffix.EstimatorBank(w, 16, 256, gap=5.0)
    sweep.sweep(blocks, pruned, w, 9)
    assert pruned.most_live < 15


def test_set_differences_give_the_boundary_sweep(spark):
    rng = random.Random(14)
    req = stream(spark, [rng.randint(0, 60) for _ in range(300)])
    sizes = curves.request_count(req)
    exact_h = {r["bucket"]: r["h"] for r in sweep.boundary_exact(req, 20, 4).collect()}
    gaps = suffix.sketched_gaps(suffix.window_sketches(req, 20, "theta", 12))  # few blocks: sketches are exact
    assert {r["bucket"]: r["h"] for r in sweep.boundary_by_gaps(gaps, sizes, 20, 4).collect()} == pytest.approx(exact_h)


def test_exact_boundary_needs_no_pairs_of_windows(spark):
    for blocks, w in random_streams(5, 2):
        req = stream(spark, blocks)
        pairs = sweep.boundary(suffix.exact_counts(req, w), curves.request_count(req), w, 3)
        assert sorted(sweep.boundary_exact(req, w, 3).collect()) == sorted(pairs.collect())
    # 10000 windows, 5 * 10**7 pairs of them
    rng, w, p = random.Random(6), 2, 5
    blocks, began = [rng.randint(1, 12) for _ in range(20_000)], time.perf_counter()
    found = {r["bucket"]: r["h"] for r in sweep.boundary_exact(stream(spark, blocks), w, p).collect()}
    want, last = {}, {}
    for t, b in enumerate(blocks):
        start, back = t // w * w, last.get(b)
        x = 0 if back is None or back >= start else math.ceil(len(set(blocks[back // w * w : start])) / w)
        if back is not None:
            want[min(x, p + 1)] = want.get(min(x, p + 1), 0) + 1
        last[b] = t
    assert found == {b: float(want.get(b, 0)) for b in found} and set(want) <= set(found)
    assert time.perf_counter() - began < 120


def test_ratios_of_sketches_need_no_pairs_of_windows(spark):
    rng = random.Random(8)
    # more blocks than a union of sketches keeps, each again and again
    wide = stream(spark, [min(rng.randint(1, 7000), rng.randint(1, 7000)) if rng.random() < 0.5 else 10_000 + i for i in range(12_000)])
    for req, w, ranges in ((wide, 400, 3), (stream(spark, [rng.randint(1, 9) for _ in range(103)]), 5, 4)):
        pairs = guarantee.f0_ratio(suffix.exact_counts(req, w), suffix.sketched_counts(suffix.window_sketches(req, w, "theta", 9), "theta"), 0.02)
        assert suffix.sketch_ratios(req, w, 9, 0.02, ranges).collect() == pairs.collect()
    # 20000 windows, 2 * 10**8 pairs of them
    many, began = stream(spark, [rng.randint(1, 9) for _ in range(40_000)]), time.perf_counter()
    assert tuple(suffix.sketch_ratios(many, 2).first()) == ("all", 20_000 * 20_001 // 2, 1.0, 1.0, 0.0)
    assert time.perf_counter() - began < 120


def test_gaps_between_suffixes_never_grow(spark):
    for blocks, w in random_streams(3, 4):
        counts = suffix.exact_counts(stream(spark, blocks), w)
        assert guarantee.gap_monotone(counts).first()["violations"] == 0


def test_closed_form_and_telescoped_equal_the_sweep(spark):
    for blocks, w in random_streams(4, 5):
        p = math.ceil(len(set(blocks)) / w)
        req = stream(spark, blocks)
        want = windowed_hits(blocks, w, p)[1:].tolist()
        sizes = curves.request_count(req)
        assert hits(curves.from_histogram(sweep.exact_windowed(req, w, p), sizes, w, p)) == want
        assert hits(curves.from_histogram(sweep.run(req, "log", w, p), sizes, w, p)) == want
        assert [r["hits"] for r in sweep.telescoped(req, w, p).orderBy("x").collect()] == want


def test_hand_example(spark):
    req = workloads.build(spark, "/root/testdata/sf0.01", "G7")
    rows = {r["bucket"]: r["h"] for r in sweep.exact_windowed(req, 2, 3).collect()}
    assert rows == {1: 3, 2: 2, 3: 1}


def test_golden_windowed_pruned_and_boundary(spark):
    req = workloads.build(spark, "/root/testdata/sf0.01", "S1")
    sizes = curves.request_count(req)
    assert hits(curves.from_histogram(sweep.exact_windowed(req, 15, 10), sizes, 15, 10)) == [542, 1608, 2648, 3683, 4745, 5839, 6874, 7863, 8829, 9850]
    pruned = sweep.run(req, lambda: suffix.PrunedEstimators(15, 15), 15, 10)
    assert hits(curves.from_histogram(pruned, sizes, 15, 10)) == [542, 1608, 2645, 3665, 4661, 5702, 6701, 7666, 8574, 9850]
    ends = sweep.boundary_exact(req, 15, 10)
    assert hits(curves.from_histogram(ends, sizes, 15, 10)) == [1364, 2175, 2938, 3977, 4982, 6018, 7004, 7954, 8865, 9850]
    assert ends.where("bucket = 0").first()["h"] == 443


def test_threshold_of_stamps_is_the_windows_own_matrix():
    rng = random.Random(6)
    blocks, w, rows, columns = np.array([rng.randint(0, 40) for _ in range(120)]), 10, 12, 16
    store = suffix.StampedMatrix(rows, columns, seed=3)
    store.w = w
    for t, b in enumerate(blocks, 1):
        store.register(t, int(b))
    for r in range(1, 13):
        fresh = suffix.StampedMatrix(rows, columns, seed=3)
        own = np.zeros((rows, columns), bool)
        for row, col in fresh.cells_of(blocks[(r - 1) * w :])[0]:
            own[: row + 1, col] = True
        assert ((store.stamps[0] >= r) == own).all()
        if r > 1:
            assert not (~(store.stamps[0] >= r - 1) & own).any()  # older windows dominate


def test_stamped_cells_equal_the_store(spark):
    rng = random.Random(7)
    blocks = [rng.randint(0, 99) for _ in range(300)]
    cells = suffix.stamped_cells(stream(spark, blocks), 10, 32, 16)
    store = suffix.StampedMatrix(16, 32)
    store.w = 10
    for t, b in enumerate(blocks, 1):
        store.register(t, b)
    dense = np.zeros((16, 32), np.int64)
    for r in cells.collect():
        dense[r["row"], r["col"]] = r["stamp"]
    assert (dense == store.stamps[0]).all()
    halves = [suffix.stamped_cells(stream(spark, blocks).where(c), 10, 32, 16) for c in ("t <= 100", "t > 100")]
    assert sorted(map(tuple, suffix.merge(*halves).collect())) == sorted(map(tuple, cells.collect()))


def test_incremental_counts_equal_fresh_ones():
    rng = random.Random(8)
    blocks, w = np.array([rng.randint(0, 60) for _ in range(200)]), 9
    store = suffix.StampedMatrix(16, 64, copies=3)
    sweep.replay(blocks, 1, store, w, 5)
    again = suffix.StampedMatrix(16, 64, copies=3, stamps=store.stamps)
    kept = {n: v for n, v in zip(store.names, store.values[: store.size], strict=True)}
    assert all(kept[n] == v for n, v in zip(again.names, again.values[: again.size], strict=True))


@pytest.mark.parametrize("block_requests", [1, 37, 100, 10_000])
def test_blocks_equal_the_sequential_pass(spark, block_requests):
    rng = random.Random(9)
    req = stream(spark, [rng.randint(0, 50) for _ in range(200)]).union(stream(spark, [rng.randint(0, 9) for _ in range(90)], "b"))
    cfg = config.CurveConfig(p=5, w=11, columns=64, rows=16, copies=3)
    one = {(r[0], r[1]): r[2] for r in approx.sequential(req, cfg).collect() if r[2]}
    many = {(r[0], r[1]): r[2] for r in approx.block_parallel(req, cfg, block_requests).collect() if r[2]}
    assert one == many


@pytest.mark.parametrize("block_requests", [22, 10**6])
def test_blocks_are_replayed_a_piece_at_a_time(spark, monkeypatch, block_requests):
    rng = random.Random(19)
    req = stream(spark, [rng.randint(0, 50) for _ in range(700)]).union(stream(spark, [rng.randint(0, 9) for _ in range(290)], "b"))
    cfg = config.CurveConfig(p=5, w=11, columns=64, rows=16, copies=3)

    def seen(blocks, *more):
        assert len(blocks) < 100, "a whole block of time at once"
        return sweep_replay(blocks, *more)

    sweep_replay = approx.replay
    one = {(r[0], r[1]): r[2] for r in approx.sequential(req, cfg).collect() if r[2]}
    monkeypatch.setattr(approx, "PIECE", 40)
    monkeypatch.setattr(approx, "replay", seen)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "16")
    try:
        many = {(r[0], r[1]): r[2] for r in approx.block_parallel(req, cfg, block_requests).collect() if r[2]}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert one == many


@pytest.mark.parametrize("wid", ["S1", "S5"])
def test_main_method_meets_the_guarantee(spark, wid):
    req = workloads.build(spark, "/root/testdata/sf0.01", wid)
    e, a = exact.curve(req, p=10, even=True), approx.curve(req, p=10, eps=0.1)
    assert guarantee.band(e, a, 0.1).where("NOT ok").count() == 0
    need = guarantee.required_eps(e, a).first()
    assert need["required_eps"] <= 0.05


def test_sketch_stores_track_exact_counts(spark):
    req = workloads.build(spark, "/root/testdata/sf0.001", "S12")
    truth = suffix.exact_counts(req, 10)
    for kind in ("theta", "hll"):
        r = guarantee.f0_ratio(truth, suffix.sketched_counts(suffix.window_sketches(req, 10, kind), kind), 0.1).first()
        assert r["low"] > 0.9 and r["high"] < 1.1


def test_estimator_properties():
    values = [random.Random(1).randint(0, 300) for _ in range(150)]
    for make in (f0.ExactCount, lambda: f0.NoisyCount(0.1), lambda: f0.BitMatrix(24, 64, "max_row"), lambda: f0.BitMatrix(24, 64, "mean_row")):
        assert set(f0.check_properties(make, values).values()) == {0}
    found = f0.check_properties(lambda: f0.BitMatrix(24, 64), values)
    assert found["consistency"] == found["idempotency"] == 0


@pytest.mark.parametrize("readout,slack", [("max_row", 4.0), ("mean_row", 1.25), ("coverage", 1.15), ("coverage_hash", 1.6)])
def test_readouts(readout, slack):
    ratios = []
    for seed in range(5):
        m = f0.BitMatrix(32, 64 if readout == "coverage_hash" else 1024, readout, seed=seed, copies=3)
        m.insert_many(np.arange(5000))
        ratios.append(m.query() / 5000)
    assert 1 / slack < np.median(ratios) < slack


def test_matrices_merge():
    a, b, c = (f0.BitMatrix(24, 128) for _ in range(3))
    a.insert_many(np.arange(100))
    b.insert_many(np.arange(50, 200))
    c.insert_many(np.arange(200))
    a.merge(b)
    assert a.query() == c.query()


def test_hashes_agree_everywhere(spark):
    import duckdb

    h = hashing.PolyHash(4, 5)
    xs = [-7, 0, 1, 2**31 - 1, 2**40 + 3, 12345]
    df = spark.createDataFrame([(x,) for x in xs], "block long")
    native = [r[0] for r in df.select(h.column(df["block"])).collect()]
    sql = [duckdb.sql(f"SELECT {h.sql(f'CAST({x} AS BIGINT)')}").fetchall()[0][0] for x in xs]
    assert native == h.values(np.array(xs)).tolist() == sql
    z = [r[0] for r in df.select(hashing.trailing_zeros(df["block"], 20)).collect()]
    assert z == hashing.trailing_zeros_of(np.array(xs), 20).tolist() == [0, 20, 0, 0, 0, 0]


def test_config_and_space():
    assert config.alpha(10, 0.1) == pytest.approx(0.005)
    assert config.copies(10**4, "theory") % 2 == 1 and config.copies(10**4) == 1
    theory = config.derive(10, 1000, 10_000, 0.1, "theory")
    assert theory.columns == 160_000 and theory.inner_p == 22 and theory.degree == 9 and theory.monotone and theory.one_sided > 0 and theory.rows == 12
    assert config.derive(10, 1000, 10_000, 0.1).columns == 4096 and config.derive(10, 1000, 10_000, 0.05).columns == 16_384
    assert config.derive(10, 150, 10_000).w == 16 and config.CurveConfig(p=10, w=15).inner_w == 8
    with pytest.warns(UserWarning):
        assert config.derive(10, 1000, 10_000, 0.001).columns == config.MOST_COLUMNS
    assert space.lower_bound_bits(24, 0.05, 10**9) == pytest.approx(576 + 400 + 29.897, abs=0.1)
    assert space.bits("main", 24, 0.05, 10**9, 10**9) == pytest.approx(6.2e9, rel=0.01)
    assert space.bits("exact", 24, 0.05, 10**9, 10**9) == pytest.approx(6.0e10, rel=0.01)
    for bad in ((2, 0.1), (4, 0.3)):
        with pytest.raises(ValueError):
            space.lower_bound_bits(*bad, 100)
    for bad in ({"p": 0}, {"eps": 0.0}, {"w": 0}):
        with pytest.raises(ValueError):
            config.check(**bad)
    with pytest.raises(ValueError):
        config.CurveConfig(p=1, w=1, copies=2)


def test_log_store_rejects_gaps():
    store = suffix.LogSuffix(3)
    store.register(1, 5)
    with pytest.raises(ValueError):
        store.register(3, 5)
    assert store.suffix_count(1) == 1.0


def test_stamped_space_is_constant_and_lists_grow():
    small, large = (approx.matrix(config.derive(10, 100, m)).size_bytes() for m in (10**3, 10**5))
    assert small == large
    store = suffix.EstimatorPerWindow(10)
    for t in range(1, 201):
        store.register(t, t % 7)
    assert len(store.live) == 20


def replay_by_request(blocks, store, w, p):
    """The sweep with every suffix read after every request."""
    store.w, hist, before = w, np.zeros(p + 2, np.int64), np.zeros(0, np.int64)
    for t, b in enumerate(blocks.tolist(), 1):
        names = list(store.names)
        store.register(t, b)
        before = np.array([dict(zip(names, before, strict=True)).get(n, 0) for n in store.names], np.int64)
        after = store.values[: store.size].copy()
        change = after - before
        share = np.append(change[1:], UNIT) - change
        np.add.at(hist, np.minimum(-(-before // (w * UNIT)), p + 1), share)
        before = after
    return hist


@pytest.mark.parametrize("more", [{}, {"copies": 3}, {"monotone": True}, {"readout": "coverage_hash"}, {"readout": "coverage_hash", "copies": 3, "monotone": True, "shrink": 0.02}])
def test_replay_by_windows_equals_replay_by_requests(more):
    rng = random.Random(11)
    for w in (1, 4, 30):
        blocks = np.array([min(rng.randint(0, 300), rng.randint(0, 300)) for _ in range(400)])
        stores = [suffix.StampedMatrix(12, 32, **more) for _ in range(2)]
        by_window = sweep.replay(blocks, 1, stores[0], w, 7)
        assert (by_window == replay_by_request(blocks, stores[1], w, 7)).all()
        assert (stores[0].stamps == stores[1].stamps).all() and by_window.sum() > 0


def test_hash_cells_equal_the_store(spark):
    rng = random.Random(12)
    blocks = [rng.randint(0, 60) for _ in range(150)]
    cells = suffix.stamped_cells(stream(spark, blocks), 10, 24, 8, copies=2, readout="coverage_hash")
    store = suffix.StampedMatrix(8, 24, copies=2, readout="coverage_hash")
    sweep.replay(np.array(blocks), 1, store, 10, 3)
    dense = np.zeros((2, 8, 24), np.int64)
    for r in cells.collect():
        dense[r["copy"], r["row"], r["col"]] = r["stamp"]
    assert (dense == store.stamps).all()
    cfg = config.CurveConfig(p=3, w=10, columns=24, rows=8, readout="coverage_hash")
    one, many = (sorted(tuple(r) for r in f.where("units != 0").collect()) for f in (approx.sequential(stream(spark, blocks), cfg), approx.block_parallel(stream(spark, blocks), cfg, 40)))
    assert one == many


@pytest.mark.parametrize("readout", ["mean_row", "coverage_hash"])
def test_estimates_from_cells_equal_the_matrix(spark, readout):
    blocks = [i * 7 % 90 for i in range(200)]
    cells = suffix.stamped_cells(stream(spark, blocks), 50, 64, 12, readout="coverage_hash" if readout == "coverage_hash" else "coverage")
    got = {r["win"]: r["x"] for r in suffix.suffix_estimates(cells, 64, readout).collect()}
    for win, x in got.items():
        m = f0.BitMatrix(12, 64, readout)
        m.insert_many(np.array(blocks[(win - 1) * 50 :]))
        assert x == pytest.approx(m.query(), abs=1e-5)


@pytest.mark.parametrize("wid,eps", [("S12", 0.5), ("G7", 0.4)])
def test_main_theorem_with_its_own_parameters(spark, wid, eps):
    req = workloads.build(spark, "/root/testdata/sf0.001", wid)
    a = approx.curve(req, p=2, eps=eps, mode="theory")
    e = exact.curve(req, p=3, w=a.where("x = 1").first()["cache_size"])
    rows = guarantee.band(e, a, eps).collect()
    assert [r["x"] for r in sorted(rows, key=lambda r: r["x"])] == [1, 2, 3] and all(r["ok"] for r in rows)


def test_known_number_of_blocks_spares_the_prepass(spark):
    req = workloads.build(spark, "/root/testdata/sf0.001", "S1")
    n = req.select("block").distinct().count()
    assert hits(approx.curve(req, p=5, n=n)) == hits(approx.curve(req, p=5))


def test_compaction_changes_nothing(monkeypatch):
    rng = random.Random(10)
    blocks = np.array([rng.randint(0, 25) for _ in range(900)])
    hists = []
    for limit in (4, 10**9):
        monkeypatch.setattr(suffix, "COMPACT_FROM", limit)
        store = suffix.StampedMatrix(16, 64, copies=3)
        hists.append((sweep.replay(blocks, 1, store, 3, 9), store.size))
    assert (hists[0][0] == hists[1][0]).all() and hists[0][1] < hists[1][1]


def test_windows_at_once_equal_request_by_request():
    rng = np.random.default_rng(11)
    for n, m, w, gap in ((40, 700, 10, None), (200, 900, 15, 15.0), (60, 640, 7, 2.0), (5, 100, 9, 0.0)):
        blocks = np.where(rng.random(m) < 0.5, rng.integers(0, n, m), rng.integers(0, n // 4 + 1, m))
        seen = []
        pairs = [(lambda: suffix.EstimatorBank(w, 12, 32, seed=3, gap=gap),) * 2]
        if gap is not None:
            pairs.append((lambda: suffix.ExactSuffixes(w, gap), lambda: suffix.PrunedEstimators(w, gap)))
        for fast, slow in pairs:
            a, b = fast(), slow()
            found = sweep.sweep(blocks, a, w, 6)
            assert (found == sweep.sweep(blocks.tolist(), b, w, 6, on_request=lambda t, x, y: seen.append(t))).all()
            assert list(a.starts) == list(b.starts) and (a.counts() == b.counts()).all()
            assert (a.inserts, a.most_live if gap is not None else 0, a.size_bytes()) == (b.inserts, b.most_live if gap is not None else 0, b.size_bytes())
            assert getattr(a, "queries", 0) == getattr(b, "queries", 0)
        assert len(seen) == m * len(pairs)


def test_telescoped_and_inclusion_keep_little(spark):
    rng = np.random.default_rng(13)
    for n in (20, 900):
        blocks = rng.integers(0, n, 3000).tolist()
        req = stream(spark, blocks)
        hist = np.cumsum(sweep.sweep(blocks, suffix.ExactSuffixes(10), 10, 4)) / UNIT
        assert [r["hits"] for r in sweep.telescoped(req, 10, 4).orderBy("x").collect()] == hist[1:5].tolist()
        checked = lru.check_inclusion(req, [5, 20, 80])
        assert [tuple(r) for r in checked.groupBy("ok").count().collect()] == [(True, 3000)]
        assert "Join" not in plans.text(checked) and "FlatMapGroups" not in plans.text(checked)


def test_replay_holds_the_cells_of_a_piece(monkeypatch):
    rng = random.Random(3)
    blocks, largest = np.array([rng.randint(0, 400) for _ in range(3000)]), []
    cfg = config.derive(10, 401, 3000)
    want = sweep.replay(blocks, 1, approx.matrix(cfg), cfg.inner_w, cfg.inner_p)
    monkeypatch.setattr(sweep, "PIECE", 100)
    store = approx.matrix(cfg)
    made = store.cells_of
    store.cells_of = lambda b: largest.append(len(b)) or made(b)
    assert sweep.replay(blocks, 1, store, cfg.inner_w, cfg.inner_p).tolist() == want.tolist()
    assert max(largest) <= 100 + cfg.inner_w and sum(largest) == 3000


@pytest.mark.parametrize("more", [{"mode": "theory"}, {"columns": 16}, {"columns": 8, "copies": 3}, {"columns": 8, "monotone": True}])
def test_few_blocks_are_replayed_by_their_sets(more, monkeypatch):
    rng = random.Random(12)
    for n in (1, 7):
        blocks = np.array([50 + min(rng.randint(1, n), rng.randint(1, n)) for _ in range(150)])
        cfg = config.derive(2, n, 150, 0.5, **more)
        plain = approx.matrix(dataclasses.replace(cfg, monotone=False))
        want = sweep.replay(blocks, 1, approx.matrix(cfg), cfg.inner_w, cfg.inner_p)
        assert sweep.replay_sets(blocks, plain, cfg.inner_w, cfg.inner_p, cfg.monotone).tolist() == want.tolist()
        monkeypatch.setattr(suffix, "COMPACT_FROM", 4)
        store = approx.matrix(cfg)
        assert sweep.replay(blocks, 1, store, cfg.inner_w, cfg.inner_p).tolist() == want.tolist()
        assert store.size < 100
        monkeypatch.undo()


def test_a_long_stream_of_few_blocks_in_theory_mode():
    rng, began = random.Random(13), time.perf_counter()
    blocks = np.array([rng.randint(0, 9) for _ in range(60_000)])
    cfg = config.derive(2, 10, 60_000, 0.5, "theory")
    hist = sweep.replay_sets(blocks, approx.matrix(dataclasses.replace(cfg, monotone=False)), cfg.inner_w, cfg.inner_p, True)
    # what the oldest suffix counts at the end, ten, is no reuse
    assert hist.sum() == 59_990 * UNIT and time.perf_counter() - began < 90


def test_remainders_by_shifts_equal_division():
    rng = np.random.default_rng(5)
    edges = np.array([0, 1, hashing.PRIME - 1, hashing.PRIME, hashing.PRIME + 1, hashing.PRIME**2, (hashing.PRIME - 1) ** 2 + hashing.PRIME - 1, (1 << 62) - 1])
    values = np.r_[edges, rng.integers(0, 1 << 62, 10_000)]
    assert (hashing.modulo_prime(values.copy()) == values % hashing.PRIME).all()
    blocks, own = np.r_[rng.integers(0, 1 << 40, 50), -3, 0], hashing.HashColumns(1, 0, 40, 4)
    want = np.array([hashing.trailing_zeros_of(h.values(blocks), 12) for h in own.hashes]).T
    assert (own.greatest(blocks, 12) == want).all()
    assert hashing.trailing_zeros_of(np.array([0, 1, 8, 12, 1 << 40, -8]), 30).tolist() == [30, 0, 3, 2, 30, 3]


@pytest.mark.parametrize("pairs", [1, 60, 1 << 19])
def test_a_bank_is_swept_by_suffixes(spark, monkeypatch, pairs):
    monkeypatch.setattr(sweep, "PAIRS", pairs)
    rng = np.random.default_rng(4)
    for n, m, w in ((40, 700, 10), (5, 100, 9), (1, 5, 1), (3, 7, 50)):
        blocks = np.where(rng.random(m) < 0.5, rng.integers(0, n, m), rng.integers(0, n // 4 + 1, m))
        want = sweep.sweep(blocks, suffix.EstimatorBank(w, 12, 32, seed=3), w, 6)
        assert (sweep.sweep_suffixes(blocks, suffix.EstimatorBank(w, 12, 32, seed=3), w, 6) == want).all()
    found = sweep.run(stream(spark, blocks.tolist()), lambda: suffix.EstimatorBank(50, 12, 32, seed=3), 50, 6).orderBy("bucket").collect()
    assert [round(r["h"] * UNIT) for r in found] == want.tolist()


def test_many_windows_hold_no_estimator_each_and_pruning_copies_none():
    blocks = np.random.default_rng(6).integers(0, 20, 40_000)
    began = time.perf_counter()
    sweep.sweep_suffixes(blocks, suffix.EstimatorBank(2, 12, 1 << 14), 2, 10)
    assert time.perf_counter() - began < 30  # copies of 20000 estimators at each window take hours
    bank = suffix.EstimatorBank(10, 12, 64, gap=1.0)
    sweep.sweep(blocks[:5000], bank, 10, 10)
    assert len(bank.greatest) < 64 and len(bank.slots) == len(set(bank.slots.tolist())) == len(bank.starts)


@pytest.mark.parametrize("more", [{}, {"copies": 3, "monotone": True}])
def test_moved_suffixes_are_followed_together(monkeypatch, more):
    rng = np.random.default_rng(12)
    blocks = np.where(rng.random(900) < 0.5, rng.integers(0, 60, 900), rng.integers(0, 15, 900))
    cfg = dataclasses.replace(config.derive(10, 60, 900, columns=32, w=8), **more)
    found = []
    for together in (0, 1 << 18):
        monkeypatch.setattr(sweep, "TOGETHER", together)
        store, calls = approx.matrix(cfg), []
        take = store.take

        def counting(window, cells, take=take, calls=calls):
            *rest, course = take(window, cells)

            def one(i):
                calls.append(i)
                return course(i)

            one.all = course.all
            return *rest, one

        store.take = counting
        found.append((sweep.replay(blocks, 1, store, cfg.inner_w, cfg.inner_p).tolist(), store.values[: store.size].tolist(), len(calls)))
    assert found[0][:2] == found[1][:2] and found[1][2] < found[0][2] // 10


def test_a_window_of_exact_suffixes_looks_at_its_own_requests_only():
    blocks, began = np.random.default_rng(7).integers(0, 2000, 300_000), time.perf_counter()
    for gap in (None, 2.0):
        hist = sweep.sweep(blocks, suffix.ExactSuffixes(2, gap), 2, 10)
        assert hist.sum() == (len(blocks) - len(np.unique(blocks))) * UNIT
    assert time.perf_counter() - began < 60  # all 150000 suffixes looked at in each window take minutes


def test_long_windows_of_exact_suffixes_equal_one_request_at_a_time():
    rng, w = np.random.default_rng(8), sweep.SQUARE + 44
    blocks = np.where(rng.random(4000) < 0.5, rng.integers(0, 700, 4000), rng.integers(0, 90, 4000))
    a, b = suffix.ExactSuffixes(w, float(w)), suffix.PrunedEstimators(w, float(w))
    assert (sweep.sweep(blocks, a, w, 3) == sweep.sweep(blocks.tolist(), b, w, 3, on_request=lambda t, x, y: None)).all()
    assert list(a.starts) == b.starts and (a.counts() == b.counts()).all() and a.most_live == b.most_live
    # a look at each suffix in each window takes longer
    blocks, began = rng.integers(0, 60_000, 900_000), time.perf_counter()
    many = suffix.ExactSuffixes(150, 1.0)
    assert sweep.sweep(blocks, many, 150, 10).sum() == (len(blocks) - len(np.unique(blocks))) * UNIT
    assert time.perf_counter() - began < 15


def test_a_window_of_a_bank_copies_and_looks_at_few_estimators():
    blocks, w = np.random.default_rng(9).integers(0, 50, 60_000), 2
    last, bank, began = sweep.last_places(blocks), suffix.EstimatorBank(w, 8, 16), time.perf_counter()
    for at in range(0, len(blocks), w):
        bank.open(at + 1)
        bank.first_seen(blocks[at : at + w], last[at : at + w])
    assert time.perf_counter() - began < 30  # with all 30000 copied and looked at in each window it takes minutes
    late = suffix.EstimatorBank(w, 8, 16, seed=1 + 29_000)
    sweep.sweep(blocks[58_000:], late, w, 5)
    assert (bank.counts()[29_000:] == late.counts()).all() and bank.inserts == w * 30_000 * 30_001 // 2


def test_column_hashes_tell_first_places_and_need_no_row_a_column(spark):
    rng = np.random.default_rng(10)
    for degree, most in ((2, 12), (4, 18), (7, 40)):
        blocks, own = np.r_[rng.integers(0, 1 << 40, 300), -3, 0, hashing.PRIME], hashing.HashColumns(1, 0, 700, degree)
        rows = np.array([hashing.trailing_zeros_of(h.values(blocks), most) for h in own.hashes]).T
        reached = rows[None] >= np.arange(most + 1)[:, None, None]
        assert (own.greatest(blocks, most) == rows).all()
        assert (own.firsts(blocks, most) == np.where(reached.any(axis=1), reached.argmax(axis=1), len(blocks))).all()
    req = stream(spark, rng.integers(0, 60, 300).tolist())
    assert "NestedLoop" not in plans.text(suffix.stamped_cells(req, 10, 24, 8, readout="coverage_hash"))


def test_ranges_of_windows_go_round_the_tasks_and_limits_follow_the_heap(spark):
    rng = np.random.default_rng(11)
    req = stream(spark, rng.integers(0, 300, 900).tolist())
    want = None
    for ranges in (1, 4, 7):
        found = suffix.sketch_ratios(req, 15, 4, ranges=ranges)
        assert "FlatMapGroupsInPandas" not in plans.text(found)  # groups would be dealt by hashes of a few keys
        want = want or found.first()
        assert found.first() == want and want["n"] == 60 * 61 // 2
    values, wins, most = rng.integers(0, 1 << 62, 2000), np.sort(rng.integers(1, 300, 2000)), 40
    kept, at, limits = suffix.least(values, wins, most)
    for i in range(most, 2000):
        limit = np.sort(values[: i + 1])[most]
        now = np.searchsorted(kept, i, side="right") - most - 1
        assert limits[now] == np.float64(limit) and at[now] <= wins[i] and (i in kept) == (values[i] <= limit)


def test_many_moved_suffixes_of_long_windows_are_followed_together():
    blocks, calls = np.random.default_rng(14).integers(0, 9000, 20_000), []
    cfg = config.derive(24, 9000, len(blocks), 0.1, columns=4096)
    want = sweep.replay(blocks, 1, approx.matrix(cfg), cfg.inner_w, cfg.inner_p)
    store = approx.matrix(cfg)
    take = store.take

    def counting(window, cells):
        *rest, course = take(window, cells)

        def one(i):
            calls.append(i)
            return course(i)

        one.all = course.all
        return *rest, one

    store.take = counting
    assert (sweep.replay(blocks, 1, store, cfg.inner_w, cfg.inner_p) == want).all()
    assert len(calls) < len(blocks) / cfg.inner_w * 4  # a matrix's rows no longer count against TOGETHER
