"""Exact curves: golden numbers, agreement of methods, simulators, closed forms, misuse."""

import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from hitcurve.operators import curves, exact, lru, ordinal, reuse
from hitcurve.sources import tables, workloads

SF = "/root/testdata/sf0.01"


def hits(curve):
    return [round(r[0], 6) for r in curve.orderBy("stream", "x").select("hits").collect()]


def stream(spark, blocks, name="all"):
    return tables.literal(spark, [int(b) for b in blocks], name)


def brute_distances(blocks):
    out = []
    for t, b in enumerate(blocks):
        r = next((s for s in range(t - 1, -1, -1) if blocks[s] == b), None)
        out.append(None if r is None else len(set(blocks[r:t])))
    return out


GOLDEN = {
    "S1": "956 1995 2952 3972 4994 6037 7012 7954 8874 9850", "S3": "5947 11993 17965 24040 30031 36103 42154 48075 54016 59900",
    "S4": "5924 11917 17749 23741 29746 35463 41278 47093 52735 58000", "S5": "1505 2952 4431 5848 7249 8674 10025 11308 12522 13500",
    "S7": "20293 23202 24992 26035 26740 27276 27686 27871 27970 27990", "S8": "11 26 31 48 60 63 69 71 72 73", "S12": "49 106 156 201 247 293 341 397 443 490",
}


@pytest.mark.parametrize("wid", GOLDEN)
def test_golden_curves(spark, wid):
    assert hits(exact.curve(workloads.build(spark, SF, wid), p=10)) == [float(x) for x in GOLDEN[wid].split()]


def test_grouped_golden(spark):
    out = exact.curve(workloads.build(spark, SF, "S10"), p=10).where("stream = 'signup'")
    assert hits(out) == [185, 388, 608, 795, 976, 1169, 1360, 1538, 1708, 1867]


def test_hand_example(spark):
    req = workloads.build(spark, SF, "G7")
    assert [r["d"] for r in reuse.distance(req).orderBy("t").collect()] == [None, None, None, 2, 2, 1, 1, 3, None, None, None, 5]
    assert hits(exact.curve(req, p=3)) == [4, 5, 6]


@pytest.mark.parametrize("least", [1, 7, 50, 1000])
def test_blocks_of_any_size_merge_to_the_same_distances(spark, least):
    rng = random.Random(31)
    blocks = [min(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(160)]
    req = stream(spark, blocks).union(stream(spark, blocks[:23][::-1], "b")).union(stream(spark, list(range(9)), "c"))
    got = {(r["stream"], r["t"]): r["d"] for r in reuse.merged_distance(reuse.previous(req), least).collect()}
    want = {(s, t): d for s, bs in (("all", blocks), ("b", blocks[:23][::-1]), ("c", list(range(9)))) for t, d in enumerate(brute_distances(bs), 1)}
    assert got == want


@pytest.mark.parametrize("method", reuse.METHODS)
def test_methods_agree(spark, method):
    rng = random.Random(1)
    blocks = [rng.randint(0, 30) for _ in range(300)]
    got = [r["d"] for r in reuse.distance(stream(spark, blocks), method).orderBy("t").collect()]
    assert got == brute_distances(blocks)


@pytest.mark.parametrize("shape", [(2, 1), (3, 2), (5, 3), (1, 8)])
def test_dominance_at_every_depth(spark, shape):
    rng = random.Random(2)
    blocks = [rng.choice([0, 0, 0, rng.randint(1, 60)]) for _ in range(500)]
    back = reuse.previous(stream(spark, blocks), chunk=7)
    points = back.select("stream", "t", F.col("r").alias("y"), F.col("r").alias("q"))
    rows = {r["t"]: r["r"] for r in back.collect()}
    want = {t: sum(1 for s in range(1, t) if rows[s] is not None and rows[s] > q) for t, q in rows.items() if q is not None}
    assert {r["t"]: r["n"] for r in reuse.dominance(points, *shape).collect()} == want


def test_previous_is_stitched_across_chunks(spark):
    rng = random.Random(3)
    blocks = [rng.choice([1, 1, 1, 2, 3, 4]) for _ in range(200)]
    a = {r["t"]: r["r"] for r in reuse.previous(stream(spark, blocks), chunk=8).collect()}
    b = {r["t"]: r["r"] for r in reuse.previous_by_join(stream(spark, blocks)).collect()}
    assert a == b


def test_earlier_greater_kernel():
    rng = np.random.default_rng(4)
    for n in (0, 1, 2, 17, 300):
        v, data = rng.integers(0, 20, n), rng.random(n) < 0.7
        want = [sum(data[j] and v[j] > v[i] for j in range(i)) for i in range(n)]
        assert reuse.earlier_greater(v, data).tolist() == want


def test_simulators_agree_with_distances(spark):
    rng = random.Random(5)
    blocks = [rng.randint(0, 12) for _ in range(250)]
    req = stream(spark, blocks)
    d = brute_distances(blocks)
    for r in lru.simulate(req, [1, 2, 5, 13]).collect():
        assert r["hits"] == sum(x is not None and x <= r["k"] for x in d)
    assert [r["position"] for r in lru.stack_positions(req).orderBy("t").collect()] == d
    assert [r["position"] for r in lru.stack_simulate(req).orderBy("t").collect()] == d
    assert lru.check_inclusion(req, [1, 3, 7]).where("NOT ok").count() == 0
    assert curves.hit_rate(reuse.distance(req), 5).first()["hit_rate"] == pytest.approx(sum(x is not None and x <= 5 for x in d) / 250)


@pytest.mark.parametrize("policy", ["lfu", "mru"])
def test_other_stacks_keep_inclusion(spark, policy):
    rng = random.Random(6)
    blocks = [min(rng.randint(0, 12), rng.randint(0, 12)) for _ in range(200)]
    places = [r["position"] for r in lru.stack_simulate(stream(spark, blocks), policy).orderBy("t").collect()]
    assert [p is None for p in places] == [b not in blocks[:i] for i, b in enumerate(blocks)]
    assert all(1 <= p <= 13 for p in places if p)


def test_closed_forms(spark, sf):
    n = tables.table(spark, sf, "part").count()
    cyclic = exact.curve(workloads.build(spark, sf, "G1", repeats=3), p=4)
    assert hits(cyclic) == [0, 0, 0, 2 * n]
    assert hits(exact.curve(workloads.build(spark, sf, "G2"), p=1)) == [999]
    assert set(hits(exact.curve(workloads.build(spark, sf, "G3"), p=5))) == {0}
    assert hits(exact.curve(workloads.build(spark, sf, "G6a"), p=1)) == [1] and hits(exact.curve(workloads.build(spark, sf, "G6b"), p=1)) == [0]
    assert set(hits(exact.curve(workloads.build(spark, sf, "S9"), p=5))) == {0}


def test_ranged_time_equals_windowed(spark, sf):
    df = tables.table(spark, sf, "lineitem", workloads.LINE_ORDER + ["l_returnflag"])
    keys = [*workloads.LINE_ORDER, "l_returnflag"]
    a = ordinal.dense_time(df, workloads.LINE_ORDER, ["l_returnflag"]).select(*keys, "t")
    b = ordinal.dense_time_windowed(df, workloads.LINE_ORDER, ["l_returnflag"]).select(*keys, "t")
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0


def test_misuse_and_edges(spark, sf):
    with pytest.raises(ValueError):
        exact.curve(stream(spark, [1, 2]), p=0)
    with pytest.raises(ValueError):
        exact.curve(stream(spark, [1, 2]))
    with pytest.raises(ValueError):
        reuse.distance(stream(spark, [1]), "guess")
    with pytest.raises(ValueError):
        ordinal.dense_time(spark.createDataFrame([(1,), (1,)], "o int"), ["o"], strict=True).count()
    with pytest.raises(ValueError):
        ordinal.request_stream(spark.createDataFrame([(1, None)], "o int, b long"), "b", ["o"], nulls="error")
    assert ordinal.request_stream(spark.createDataFrame([(1, None), (2, 5)], "o int, b long"), "b", ["o"]).collect()[0]["t"] == 1
    assert hits(exact.curve(stream(spark, [7]), p=3)) == [0, 0, 0]
    assert hits(exact.curve(stream(spark, [-1, 0, -1, 0]), w=1)) == [0, 2]
    empty = stream(spark, [1]).limit(0)
    assert exact.curve(empty, p=2).count() == 0


def test_curve_lookup_and_shapes(spark):
    req = stream(spark, workloads.HAND)
    c = exact.curve(req, p=3)
    assert [r["hit_rate"] * 12 for r in curves.at(c, [1, 2, 5, 99]).orderBy("k").collect()] == pytest.approx([0, 4, 5, 6])
    assert sorted(map(tuple, curves.long(curves.wide(c, 3), 3).collect())) == [("all", 1, 4.0), ("all", 2, 5.0), ("all", 3, 6.0)]
    h = curves.histogram(reuse.distance(req), 2)
    assert curves.as_array(h, 3).first()["h"] == [4, 1, 1] and curves.as_map(h).first()["h"] == {1: 4, 2: 1, 3: 1}
    assert curves.running(curves.as_array(h, 3)).first()["hits"] == [4, 5, 6]
    assert [r["miss_rate"] for r in curves.miss_rate(c).orderBy("x").collect()] == pytest.approx([8 / 12, 7 / 12, 6 / 12])


def test_distinct_between_any_pairs(spark):
    rng = random.Random(8)
    blocks = [rng.randint(0, 15) for _ in range(120)]
    pairs = {tuple(sorted((rng.randint(1, 121), rng.randint(1, 121)))) for _ in range(150)}
    asked = spark.createDataFrame([("all", a, b) for a, b in pairs], "stream string, lo long, hi long")
    got = {(r["lo"], r["hi"]): r["x"] for r in reuse.distinct_between(stream(spark, blocks), asked).collect()}
    assert got == {(a, b): len(set(blocks[a - 1 : b - 1])) for a, b in pairs}


@pytest.mark.parametrize("size", [1, 7, 50, None])
def test_distances_are_counted_in_blocks_of_time(spark, size):
    rng = random.Random(47)
    blocks = [min(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(160)]
    req = stream(spark, blocks).union(stream(spark, blocks[:23][::-1], "b")).union(stream(spark, list(range(9)), "c"))
    within, items, sizes = reuse.time_blocks(req, size)
    assert {tuple(r) for r in sizes.collect()} == {tuple(r) for r in curves.request_count(req).collect()}
    for w in (1, 3):
        assert {tuple(r) for r in reuse.counted(within, items, w).collect()} == {tuple(r) for r in curves.histogram(reuse.distance(req), w).collect()}


def test_words_are_timed_by_sorted_texts(spark):
    rows = [(3, "b  a\tB"), (1, "x y"), (2, None), (5, ""), (4, "a")]
    req = workloads.token_stream(spark.createDataFrame(rows, "doc_id long, text string"), ["doc_id"])
    words = {r[1]: r[0] for r in spark.createDataFrame([(w,) for w in "abxy"], "w string").select("w", tables.md5_block(F.col("w"))).collect()}
    assert [words[r["block"]] for r in req.orderBy("t").collect()] == list("xybaba") and [r["t"] for r in req.orderBy("t").collect()] == [1, 2, 3, 4, 5, 6]
    again = workloads.token_stream(spark.createDataFrame([*rows, (1, "a b")], "doc_id long, text string"), ["doc_id"])  # keys repeat: words by place
    assert {words[r["block"]] for r in again.orderBy("t").limit(2).collect()} == {"x", "a"}


def test_stack_positions_of_many_blocks(spark):
    rng = np.random.default_rng(8)
    blocks = np.concatenate([np.arange(60_000), rng.permutation(60_000)])
    began = time.perf_counter()
    found = lru.stack_positions(stream(spark, blocks.tolist())).orderBy("t").collect()
    assert time.perf_counter() - began < 40  # searching a list of 60000 blocks takes minutes
    assert [r["position"] for r in found[:60_000]] == [None] * 60_000
    assert [found[60_000 + k]["position"] for k in range(3)] == [60_000 - int(blocks[60_000 + k]) + int((blocks[60_000 : 60_000 + k] < blocks[60_000 + k]).sum()) for k in range(3)]
