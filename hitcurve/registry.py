"""Names of the engine's queries and their SQL; SQL follows the definitions, never the engine's formulas."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hitcurve import experiments
from hitcurve.functions import config, f0, hashing, space, sqlfn
from hitcurve.operators import apply, approx, baseline, curves, exact, guarantee, lru, ops, ordinal, reuse, suffix, sweep
from hitcurve.sources import tables, workloads
from hitcurve.streaming import queries as streaming

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
P = 10


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return QUERIES


def oracle_sql() -> dict[str, str]:
    return ORACLES


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The approximate curve of the main stream, by time blocks in parallel."""
    return approx.curve(workloads.build(spark, sf_dir, "S1"), p=P, eps=0.1)


def add(name: str, query: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def on(wid: str, make: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: make(workloads.build(spark, sf_dir, wid))


# ---------------------------------------------------------------- SQL by definition


def with_req(wid: str, body: str) -> str:
    return f"WITH req AS ({workloads.sql(wid)}), sizes AS (SELECT stream, count(*) AS m, count(DISTINCT block) AS n FROM req GROUP BY stream)\n{body}"


PREV = ", prev AS (SELECT *, lag(t) OVER (PARTITION BY stream, block ORDER BY t) AS r FROM req)"
DIST = PREV + """, counted AS (SELECT a.stream, a.t, count(*) AS d FROM prev a JOIN prev b ON a.stream = b.stream AND b.t >= a.r AND b.t < a.t AND (b.r IS NULL OR b.r < a.r)
 WHERE a.r IS NOT NULL GROUP BY a.stream, a.t), dist AS (SELECT p.stream, p.t, p.block, p.r, c.d FROM prev p LEFT JOIN counted c ON p.stream = c.stream AND p.t = c.t)"""


def width(p: int) -> str:
    return f"(SELECT CAST(ceil(max(n) / {p}.0) AS BIGINT) FROM sizes)"


def windowed_sql(w: str) -> str:
    """Distances measured from the start of the window of the previous request."""
    return PREV + f""", starts AS (SELECT stream, t, (CAST(ceil(r / {w}::DOUBLE) AS BIGINT) - 1) * {w} + 1 AS tau FROM prev WHERE r IS NOT NULL),
 dist AS (SELECT a.stream, a.t, count(*) AS d FROM starts a JOIN prev b ON a.stream = b.stream AND b.t >= a.tau AND b.t < a.t AND (b.r IS NULL OR b.r < a.tau) GROUP BY a.stream, a.t)"""


def points_sql(p: int, w: str, columns: str = "x, cache_size, hits, hit_rate, m") -> str:
    return f"""SELECT stream, {columns} FROM (SELECT s.stream, CAST(g.x AS INT) AS x, CAST(g.x * {w} AS BIGINT) AS cache_size, CAST(count(d.t) AS DOUBLE) AS hits, CAST(count(d.t) AS DOUBLE) / s.m AS hit_rate, s.m AS m
 FROM sizes s CROSS JOIN range(1, {p + 1}) g(x) LEFT JOIN dist d ON d.stream = s.stream AND d.d <= g.x * {w} GROUP BY s.stream, g.x, s.m)"""


def even_width(p: int) -> str:
    return f"(SELECT CAST(2 * ceil(max(n) / {2 * p}.0) AS BIGINT) FROM sizes)"


def band_sql(wid: str, p: int, eps: float) -> str:
    return with_req(wid, "").replace("\n", "") + DIST + f""", curve AS ({points_sql(p + 1, even_width(p))})
 SELECT stream, x, coalesce(lag(hit_rate) OVER (PARTITION BY stream ORDER BY x), 0) - {eps}::DOUBLE AS lo, hit_rate + {eps}::DOUBLE AS hi, true AS ok FROM curve"""


def curve_sql(wid: str, p: int = P, columns: str = "x, cache_size, hits, hit_rate, m") -> str:
    return with_req(wid, "").replace("\n", "") + DIST + points_sql(p, width(p), columns)


def dist_sql(wid: str, body: str) -> str:
    return with_req(wid, "").replace("\n", "") + DIST + " " + body


def prev_sql(wid: str, body: str) -> str:
    return with_req(wid, "").replace("\n", "") + PREV + " " + body


def curve_cte(wid: str, body: str, p: int = P) -> str:
    return with_req(wid, "").replace("\n", "") + DIST + f", curve AS ({points_sql(p, width(p))}) " + body


# ---------------------------------------------------------------- exact methods

add("t_dense_time", lambda s, d: workloads.numbered(s, d).select("event_id", "t"), "SELECT event_id, row_number() OVER (ORDER BY ts, event_id) AS t FROM events")
add("prev_request", on("S1", reuse.previous), prev_sql("S1", "SELECT stream, t, block, r FROM prev"))
add("next_request", on("S5", reuse.following), prev_sql("S5", "SELECT stream, t, block, lead(t) OVER (PARTITION BY stream, block ORDER BY t) AS nxt FROM req"))
for _name, _method, _wid in (("def", "range_join", "S12"), ("first", "first_occurrence", "S12"), ("fanout", "fanout", "S1"), ("tree", "tree", "S10"), ("merge", "block_merge", "S5")):
    add(f"reuse_distance_{_name}", on(_wid, partial(reuse.distance, method=_method)), dist_sql(_wid, "SELECT stream, t, block, r, d FROM dist"))
add("suffix_count_pairs", on("S12", lambda r: reuse.distinct_between(r, reuse.previous(r).where("r IS NOT NULL").select("stream", F.col("r").alias("lo"), F.col("t").alias("hi")))),
    prev_sql("S12", "SELECT a.stream, a.r AS lo, a.t AS hi, count(DISTINCT b.block) AS x FROM prev a JOIN req b ON a.stream = b.stream AND b.t >= a.r AND b.t < a.t WHERE a.r IS NOT NULL GROUP BY a.stream, a.r, a.t"))
for _wid in ("S1", "S3", "S5"):
    add(f"hist_exact_{_wid}", on(_wid, lambda r: curves.histogram(reuse.distance(r), 15)), dist_sql(_wid, "SELECT stream, CAST(ceil(d / 15.0) AS INT) AS bucket, count(*) AS h FROM dist WHERE d IS NOT NULL GROUP BY 1, 2"))
for _wid in workloads.NAMES:
    if _wid != "G7":
        add(f"curve_exact_{_wid}", on(_wid, partial(exact.curve, p=P)), curve_sql(_wid, P) if workloads.sql(_wid) else None)
# the hand-made stream's jobs, on given tables
add("curve_exact_G7", on("G7customer", partial(exact.curve, p=3)), curve_sql("G7customer", 3))
add("curve_full_res_S1", on("S1", partial(exact.curve, w=1)), with_req("S1", "").replace("\n", "") + DIST + ", top AS (SELECT max(n) AS n FROM sizes), g AS (SELECT unnest(range(1, n + 1)) AS x FROM top)"
    + " SELECT s.stream, CAST(g.x AS INT) AS x, g.x AS cache_size, CAST(count(d.t) AS DOUBLE) AS hits, CAST(count(d.t) AS DOUBLE) / s.m AS hit_rate, s.m AS m FROM sizes s CROSS JOIN g LEFT JOIN dist d ON d.stream = s.stream AND d.d <= g.x GROUP BY s.stream, g.x, s.m")
add("hit_flags_S1", on("S1", lambda r: lru.hit_flags(reuse.distance(r), 50)), dist_sql("S1", "SELECT stream, t, coalesce(d <= 50, false) AS hit FROM dist"))
add("hit_rate_S5", on("S5", lambda r: curves.hit_rate(reuse.distance(r), 500)), dist_sql("S5", "SELECT stream, avg(CASE WHEN d <= 500 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END) AS hit_rate FROM dist GROUP BY stream"))
add("lru_sim_S1", on("S1", partial(lru.simulate, ks=[10, 50, 100, 150])), dist_sql("S1", "SELECT stream, CAST(k AS INT) AS k, count(*) FILTER (WHERE d <= k) AS hits, count(*) AS m FROM dist, (VALUES (10), (50), (100), (150)) v(k) GROUP BY stream, k"))
add("stack_pos_S12", on("S12", lru.stack_positions), dist_sql("S12", "SELECT stream, t, block, d AS position FROM dist"))
add("stack_lru_S12", on("S12", lru.stack_simulate), dist_sql("S12", "SELECT stream, t, block, d AS position FROM dist"))
add("stack_mru_S12", on("S12", partial(lru.stack_simulate, priority="mru")))
add("stack_lfu_S12", on("S12", partial(lru.stack_simulate, priority="lfu")))
add("inclusion_S1", on("S1", partial(lru.check_inclusion, ks=[5, 20, 80])), with_req("S1", "SELECT stream, t, true AS ok FROM req"))
for _wid in ("S1", "S5", "S10"):
    add(f"miss_curve_{_wid}", on(_wid, lambda r: curves.miss_rate(exact.curve(r, p=P)).select("stream", "x", "miss_rate")), curve_cte(_wid, "SELECT stream, x, 1 - hit_rate AS miss_rate FROM curve"))
    add(f"cold_share_{_wid}", on(_wid, lambda r: curves.cold_share(reuse.previous(r))), prev_sql(_wid, "SELECT stream, avg(CASE WHEN r IS NULL THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END) AS cold_share FROM prev GROUP BY stream"))
    add(f"size_for_{_wid}", on(_wid, lambda r: apply.size_for(exact.curve(r, p=P), 0.5)), curve_cte(_wid, "SELECT stream, min(cache_size) AS cache_size, min(hit_rate) AS hit_rate FROM curve WHERE hit_rate >= 0.5 GROUP BY stream"))
    add(f"marginal_{_wid}", on(_wid, lambda r: apply.marginal(exact.curve(r, p=P))), curve_cte(_wid, "SELECT stream, x, hit_rate - coalesce(lag(hit_rate) OVER (PARTITION BY stream ORDER BY x), 0) AS gain FROM curve"))
add("curve_at_S1", on("S1", lambda r: curves.at(exact.curve(r, p=P), [1, 20, 77, 150, 999])), curve_cte("S1", "SELECT s.stream, CAST(k AS BIGINT) AS k, coalesce(max(c.hit_rate), 0) AS hit_rate FROM sizes s CROSS JOIN (VALUES (1), (20), (77), (150), (999)) v(k) LEFT JOIN curve c ON c.stream = s.stream AND c.cache_size <= k GROUP BY s.stream, k"))

# ---------------------------------------------------------------- sweeps and suffix stores

for _wid in ("S1", "S2", "S3", "S4", "S5", "G5"):
    add(f"sweep_trivial_{_wid}", on(_wid, lambda r: _windowed(r, P)), with_req(_wid, "").replace("\n", "") + windowed_sql(width(P)) + points_sql(P, width(P)))
add("sweep_log_S12", on("S12", lambda r: curves.from_histogram(sweep.run(r, "log", 2, 5), curves.request_count(r), 2, 5)), with_req("S12", "").replace("\n", "") + windowed_sql("2") + points_sql(5, "2"))
add("sweep_log_G7", on("G7nation", lambda r: curves.from_histogram(sweep.run(r, "log", 2, 3), curves.request_count(r), 2, 3)), with_req("G7nation", "").replace("\n", "") + windowed_sql("2") + points_sql(3, "2"))
add("sweep_telescoped_S1", on("S1", lambda r: sweep.telescoped(r, 15, P)), with_req("S1", "").replace("\n", "") + windowed_sql("15") + points_sql(P, "15", "x, hits"))
COUNTS_SQL = ', wins AS (SELECT DISTINCT stream, CAST(ceil(t / {w}.0) AS BIGINT) AS win FROM req), counts AS (SELECT a.stream, a.win, b.win AS "at", count(DISTINCT q.block) AS x FROM wins a JOIN wins b ON a.stream = b.stream AND a.win <= b.win JOIN req q ON q.stream = a.stream AND q.t > (a.win - 1) * {w} AND q.t <= b.win * {w} GROUP BY a.stream, a.win, b.win)'
add("suffix_counts_S12", on("S12", partial(suffix.exact_counts, w=5)), with_req("S12", "").replace("\n", "") + COUNTS_SQL.format(w=5) + ' SELECT stream, win, "at", x FROM counts')
add("sweep_boundary_S12", on("S12", lambda r: sweep.boundary_exact(r, 5, 2)), with_req("S12", "").replace("\n", "") + COUNTS_SQL.format(w=5) + """, moved AS (SELECT stream, win, "at", x - coalesce(lag(x) OVER (PARTITION BY stream, win ORDER BY "at"), 0) AS change, coalesce(lag(x) OVER (PARTITION BY stream, win ORDER BY "at"), 0) AS start FROM counts),
 paired AS (SELECT *, lead(change) OVER (PARTITION BY stream, "at" ORDER BY win) AS newer FROM moved)
 SELECT stream, CAST(least(ceil(start / 5.0), 3) AS INT) AS bucket, CAST(sum(CASE WHEN win < "at" THEN newer - change ELSE least(5, (SELECT m FROM sizes) - ("at" - 1) * 5) - change END) AS DOUBLE) AS h FROM paired GROUP BY 1, 2""")
ENDS_SQL = """, wins AS (SELECT DISTINCT stream, CAST(ceil(t / {w}.0) AS BIGINT) AS win FROM req), held AS (SELECT DISTINCT stream, block, CAST(ceil(t / {w}.0) AS BIGINT) AS win FROM req),
 lasts AS (SELECT w.stream, w.win AS "at", h.block, max(h.win) AS last FROM wins w JOIN held h ON h.stream = w.stream AND h.win <= w.win GROUP BY w.stream, w.win, h.block),
 counts AS (SELECT a.stream, a.win, l."at", count(*) AS x FROM wins a JOIN lasts l ON l.stream = a.stream AND l."at" >= a.win AND l.last >= a.win GROUP BY a.stream, a.win, l."at")"""
BOUNDARY_SQL = """, moved AS (SELECT stream, win, "at", x - coalesce(lag(x) OVER (PARTITION BY stream, win ORDER BY "at"), 0) AS change, coalesce(lag(x) OVER (PARTITION BY stream, win ORDER BY "at"), 0) AS start FROM counts),
 paired AS (SELECT *, lead(change) OVER (PARTITION BY stream, "at" ORDER BY win) AS newer FROM moved)
 SELECT stream, CAST(least(ceil(start / {w}.0), {over}) AS INT) AS bucket, CAST(sum(CASE WHEN win < "at" THEN newer - change ELSE least({w}, (SELECT m FROM sizes) - ("at" - 1) * {w}) - change END) AS DOUBLE) AS h FROM paired GROUP BY 1, 2"""
add("sweep_boundary_S1", on("S1", lambda r: sweep.boundary_exact(r, 15, P)), with_req("S1", "").replace("\n", "") + ENDS_SQL.format(w=15) + BOUNDARY_SQL.format(w=15, over=P + 1))
add("pruned_exact_S1", on("S1", lambda r: curves.from_histogram(sweep.run(r, lambda: suffix.ExactSuffixes(15, 15), 15, P), curves.request_count(r), 15, P)))
add("pruned_exact_S5", on("S5", lambda r: curves.from_histogram(sweep.run(r, lambda: suffix.ExactSuffixes(150, 150), 150, P), curves.request_count(r), 150, P)))
def _by_sketches(req: DataFrame, kind: str, lg: int = 12) -> DataFrame:
    """The boundary sweep at P points over Spark's own sketches of each window; "difference" takes the gaps of suffixes from set differences."""
    _, w, sizes = exact.widths(req, P, None)
    sketches = suffix.window_sketches(req, w, "hll" if kind == "hll" else "theta", lg)
    hist = sweep.boundary_by_gaps(suffix.sketched_gaps(sketches), sizes, w, P) if kind == "difference" else sweep.boundary(suffix.sketched_counts(sketches, kind), sizes, w, P)
    return curves.from_histogram(hist, sizes, w, P)


def _by_store(req: DataFrame, make: Callable[[int, int], object], double: bool = True) -> DataFrame:
    """The sweep at P points over a store made of (inner width, blocks)."""
    n, _ = curves.request_count(req).agg(F.max("n"), F.max("m")).first()
    cfg = config.CurveConfig(p=P, w=config.even_width(n or 1, P), double_points=double)
    hist = sweep.run(req, lambda: make(cfg.inner_w, n or 1), cfg.inner_w, cfg.inner_p)
    return approx.finish(hist.select("stream", "bucket", (F.col("h") * suffix.UNIT).cast("long").alias("units")), curves.request_count(req), cfg)


for _wid in ("S1", "S5"):
    add(f"estimator_per_window_{_wid}", on(_wid, lambda r: _by_store(r, lambda w, n: suffix.EstimatorBank(w, config.rows_for(n), 1024))))
    add(f"pruned_sketch_{_wid}", on(_wid, lambda r: _by_store(r, lambda w, n: suffix.EstimatorBank(w, config.rows_for(n), 1024, gap=0.1 * w))))
    add(f"band_per_window_{_wid}", on(_wid, lambda r: guarantee.band(exact.curve(r, p=P, even=True), _by_store(r, lambda w, n: suffix.EstimatorBank(w, config.rows_for(n), 4096)), 0.1).select("stream", "x", "ok")),
        with_req(_wid, f"SELECT s.stream, CAST(g.x AS INT) AS x, true AS ok FROM sizes s, range(1, {P + 1}) g(x)"))
for _wid, _kind in (("S1", "theta"), ("S5", "theta"), ("S5", "hll"), ("S10", "hll")):
    add(f"curve_{_kind}_{_wid}", on(_wid, partial(_by_sketches, kind=_kind)))
add("curve_theta_difference_S5", on("S5", partial(_by_sketches, kind="difference")))
add("f0_ratio_S5", on("S5", lambda r: suffix.sketch_ratios(r, 150, lg=8)))


CELLS = {"w": 15, "columns": 64, "rows": 16}


def cells_sql(wid: str) -> str:
    row, col = hashing.hash_pair(1, 0, 4)
    rho = "CASE WHEN h = 0 THEN 15 ELSE least(bit_count((h & -h) - 1), 15) END"
    return with_req(wid, "").replace("\n", "") + f""", hashed AS (SELECT stream, CAST(ceil(t / 15.0) AS BIGINT) AS win, {row.sql('block')} AS h, {col.sql('block')} % 64 AS col FROM req),
 hit AS (SELECT stream, win, {rho} AS rho, col FROM hashed),
 cells AS (SELECT stream, CAST(0 AS INT) AS copy, CAST(g.row AS INT) AS row, CAST(col AS INT) AS col, max(win) AS stamp FROM hit JOIN range(0, 16) g(row) ON g.row <= rho GROUP BY stream, g.row, col)"""


HASH_CELLS = {"w": 15, "columns": 32, "rows": 12, "copies": 2}


def hash_cells_sql(wid: str) -> str:
    """Cells of columns with a hash function each: the functions are rows of coefficients."""
    drawn = ", ".join(f"({c}, {j}, {', '.join(map(str, h.coefficients))})" for c in range(2) for j, h in enumerate(hashing.HashColumns(1, c, 32, 4).hashes))
    x, prime = f"((block % {hashing.PRIME} + {hashing.PRIME}) % {hashing.PRIME})", hashing.PRIME
    h = f"(((((((a % {prime}) * {x} + b) % {prime}) * {x} + c) % {prime}) * {x}) + d) % {prime}"
    return with_req(wid, "").replace("\n", "") + f""", functions(copy, col, a, b, c, d) AS (VALUES {drawn}),
 hashed AS (SELECT stream, CAST(ceil(t / 15.0) AS BIGINT) AS win, copy, col, CAST({h} AS BIGINT) AS h FROM req CROSS JOIN (SELECT copy, col, a::BIGINT AS a, b::BIGINT AS b, c::BIGINT AS c, d::BIGINT AS d FROM functions)),
 hit AS (SELECT stream, win, copy, col, CASE WHEN h = 0 THEN 11 ELSE least(bit_count((h & -h) - 1), 11) END AS rho FROM hashed),
 cells AS (SELECT stream, CAST(copy AS INT) AS copy, CAST(g.row AS INT) AS row, CAST(col AS INT) AS col, max(win) AS stamp FROM hit JOIN range(0, 12) g(row) ON g.row <= rho GROUP BY stream, copy, g.row, col)"""


add("hash_cells_S1", on("S1", lambda r: hashing.with_cells(r, 64, 16).select("stream", "t", F.col("cells")[0]["row"].alias("row"), F.col("cells")[0]["col"].alias("col"))),
    with_req("S1", "").replace("\n", "") + f", hashed AS (SELECT stream, t, {hashing.hash_pair(1, 0, 4)[0].sql('block')} AS h, {hashing.hash_pair(1, 0, 4)[1].sql('block')} % 64 AS col FROM req) SELECT stream, t, CAST(CASE WHEN h = 0 THEN 15 ELSE least(bit_count((h & -h) - 1), 15) END AS INT) AS row, CAST(col AS INT) AS col FROM hashed")
add("stamped_cells_S1", on("S1", partial(suffix.stamped_cells, **CELLS)), cells_sql("S1") + " SELECT stream, copy, row, col, stamp FROM cells")
add("stamped_cells_hash_S1", on("S1", partial(suffix.stamped_cells, readout="coverage_hash", **HASH_CELLS)), hash_cells_sql("S1") + " SELECT stream, copy, row, col, stamp FROM cells")
add("stamped_cells_hash_S12", on("S12", partial(suffix.stamped_cells, readout="coverage_hash", **HASH_CELLS)), hash_cells_sql("S12") + " SELECT stream, copy, row, col, stamp FROM cells")
add("suffix_f0_hash_S1", on("S1", lambda r: suffix.suffix_estimates(suffix.stamped_cells(r, readout="coverage_hash", **HASH_CELLS), 32, "coverage_hash")),
    hash_cells_sql("S1") + """, occ AS (SELECT w.stream, c.copy, w.win, c.row, count(*) AS n FROM (SELECT DISTINCT stream, stamp AS win FROM cells) w JOIN cells c ON c.stream = w.stream AND c.stamp >= w.win GROUP BY w.stream, c.copy, w.win, c.row),
 low AS (SELECT stream, copy, win, min(row) AS row, arg_min(n, row) AS n FROM occ WHERE n <= 22 GROUP BY stream, copy, win)
 SELECT stream, copy, win, round(ln(1 - n / 32.0::DOUBLE) / ln(1 - pow(2.0::DOUBLE, -row)), 6) AS x FROM low""")  # fmt: skip
add("suffix_f0_meanrow_S1", on("S1", lambda r: suffix.suffix_estimates(suffix.stamped_cells(r, **CELLS), 64, "mean_row")),
    cells_sql("S1") + f" SELECT w.stream, CAST(0 AS INT) AS copy, w.win, round({f0.LOG_MEAN_CONSTANT * 64}::DOUBLE * pow(2.0::DOUBLE, count(*) / 64.0::DOUBLE), 6) AS x FROM (SELECT DISTINCT stream, stamp AS win FROM cells) w JOIN cells c ON c.stream = w.stream AND c.stamp >= w.win GROUP BY w.stream, w.win")
add("suffix_f0_maxrow_S1", on("S1", lambda r: suffix.suffix_estimates(suffix.stamped_cells(r, **CELLS), 64, "max_row")),
    cells_sql("S1") + " SELECT w.stream, CAST(0 AS INT) AS copy, w.win, pow(2.0, max(c.row)) AS x FROM (SELECT DISTINCT stream, stamp AS win FROM cells) w JOIN cells c ON c.stream = w.stream AND c.stamp >= w.win GROUP BY w.stream, w.win")
add("suffix_f0_coverage_S1", on("S1", lambda r: suffix.suffix_estimates(suffix.stamped_cells(r, **CELLS), 64)),
    cells_sql("S1") + """, occ AS (SELECT w.stream, w.win, c.row, count(*) AS n FROM (SELECT DISTINCT stream, stamp AS win FROM cells) w JOIN cells c ON c.stream = w.stream AND c.stamp >= w.win GROUP BY w.stream, w.win, c.row),
 low AS (SELECT stream, win, min(row) AS row, arg_min(n, row) AS n FROM occ WHERE n <= 44 GROUP BY stream, win)
 SELECT stream, CAST(0 AS INT) AS copy, win, round(pow(2.0, row) * ln(1 - n / 64.0::DOUBLE) / ln(1 - 1 / 64.0::DOUBLE), 6) AS x FROM low""")  # fmt: skip
add("sliding_f0_S1", on("S1", lambda r: suffix.suffix_estimates(suffix.stamped_cells(r, **CELLS), 64).where("win >= 600").agg(F.max("x").alias("x"))),
    cells_sql("S1") + """, occ AS (SELECT w.win, c.row, count(*) AS n FROM (SELECT DISTINCT stamp AS win FROM cells) w JOIN cells c ON c.stamp >= w.win GROUP BY w.win, c.row),
 low AS (SELECT win, min(row) AS row, arg_min(n, row) AS n FROM occ WHERE n <= 44 GROUP BY win)
 SELECT max(round(pow(2.0, row) * ln(1 - n / 64.0::DOUBLE) / ln(1 - 1 / 64.0::DOUBLE), 6)) AS x FROM low WHERE win >= 600""")  # fmt: skip
for _wid in ("S1", "S3", "S5", "S10"):
    add(f"curve_stamped_{_wid}", on(_wid, partial(approx.curve, p=P, eps=0.1)))
add("curve_stamped_sequential_S1", on("S1", partial(approx.curve, p=P, eps=0.1, plan="sequential")))
add("curve_stamped_blocks_S1", on("S1", partial(approx.curve, p=P, eps=0.1, block_requests=500)))
for _wid in ("S1", "S3", "S5", "S10"):
    for _eps in (0.05, 0.1, 0.2):
        add(f"band_ok_{_wid}" + ("" if _eps == 0.1 else f"_{round(100 * _eps):03d}"), on(_wid, lambda r, eps=_eps: _band(r, P, eps).select("stream", "x", "lo", "hi", "ok")), band_sql(_wid, P, _eps))
add("curve_theory_S12", on("S12", partial(approx.curve, p=2, eps=0.5, mode="theory")))
add("band_theory_S12", on("S12", lambda r: _band(r, 2, 0.5, mode="theory").select("stream", "x", "lo", "hi", "ok")), band_sql("S12", 2, 0.5))
add("curve_hash_columns_S1", on("S1", partial(approx.curve, p=P, eps=0.1, columns=256, readout="coverage_hash")))
add("band_hash_columns_S1", on("S1", lambda r: _band(r, P, 0.1, columns=4096, readout="coverage_hash").select("stream", "x", "lo", "hi", "ok")), band_sql("S1", P, 0.1))
for _wid in ("S1", "S5"):
    add(f"band_windowed_{_wid}", on(_wid, lambda r: guarantee.band(exact.curve(r, p=P), _windowed(r, P), 0.0).select("stream", "x", "ok")), with_req(_wid, f"SELECT s.stream, CAST(g.x AS INT) AS x, true AS ok FROM sizes s, range(1, {P + 1}) g(x)"))
add("gap_monotone_S12", on("S12", lambda r: guarantee.gap_monotone(suffix.exact_counts(r, 5))), "SELECT 'all' AS stream, CAST(0 AS BIGINT) AS violations")
def _properties(spark: SparkSession, req: DataFrame) -> DataFrame:
    """(estimator, property, violations): the three properties over the blocks of a stream in order."""
    make = {"exact": f0.ExactCount, "noisy": lambda: f0.NoisyCount(0.1), "max_row": lambda: f0.BitMatrix(24, 64, "max_row"), "mean_row": lambda: f0.BitMatrix(24, 64, "mean_row")}

    def run(pdf):
        import pandas as pd

        blocks = pdf.sort_values("t")["block"].tolist()
        return pd.DataFrame([(name, k, n) for name, of in make.items() for k, n in f0.check_properties(of, blocks).items()], columns=["estimator", "property", "violations"])

    return req.groupBy("stream").applyInPandas(run, "estimator string, property string, violations long")


add("f0_properties_S12", lambda s, d: _properties(s, workloads.build(s, d, "S12")), "SELECT estimator, property, CAST(0 AS BIGINT) AS violations FROM (VALUES ('exact'), ('noisy'), ('max_row'), ('mean_row')) e(estimator), (VALUES ('consistency'), ('idempotency'), ('monotonicity')) p(property)")
add("f0_ratio_S12", on("S12", lambda r: suffix.sketch_ratios(r, 5)))
for _kind in ("approx", "hll", "theta"):
    add(f"f0_native_{_kind}_S1", on("S1", partial(f0.native, kind=_kind)))


def _band(req: DataFrame, p: int, eps: float, mode: str = "practical", **more) -> DataFrame:
    """The guarantee's verdicts at points 1..p + 1."""
    n, m = curves.request_count(req).agg(F.max("n"), F.max("m")).first()
    cfg = config.derive(p, n or 1, m or 1, eps, mode, **more | {"beyond": True})
    return guarantee.band(exact.curve(req, p=p + 1, w=cfg.w), approx.curve(req, cfg=cfg), eps)


def _windowed(req: DataFrame, p: int) -> DataFrame:
    p, w, sizes = exact.widths(req, p, None)
    return curves.from_histogram(sweep.exact_windowed(req, w, p), sizes, w, p)


# ---------------------------------------------------------------- baselines, measures, uses

SAMPLED = f"kept AS (SELECT stream, block, row_number() OVER (PARTITION BY stream ORDER BY t) AS t FROM all_req WHERE ({hashing.PolyHash(2, 1).sql('block')}) % 1048576 < 524288)"
add("sampled_curve_S1", on("S1", lambda r: baseline.sampled_curve(r, 0.5, 15, P)), "WITH all_req AS (" + workloads.sql("S1") + f"), {SAMPLED}, req AS (SELECT * FROM kept), sizes AS (SELECT stream, count(*) AS m FROM req GROUP BY stream)" + DIST.replace("dist AS (SELECT p.stream, p.t, p.block, p.r, c.d FROM", "dist AS (SELECT p.stream, p.t, p.block, p.r, c.d * 2 AS d FROM") + points_sql(P, "15"))
add("reuse_time_curve_S1", on("S1", lambda r: baseline.reuse_time_curve(r, 15, P)), prev_sql("S1", f""", times AS (SELECT stream, t - r AS span, count(*) AS k FROM prev WHERE r IS NOT NULL GROUP BY 1, 2),
 steps AS (SELECT t.stream, span, k, m, coalesce(sum(k) OVER (PARTITION BY t.stream ORDER BY span ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS shorter, span - coalesce(lag(span) OVER (PARTITION BY t.stream ORDER BY span), 0) AS step FROM times t JOIN sizes s ON t.stream = s.stream),
 far AS (SELECT stream, k, sum(step * (1 - CAST(shorter AS DOUBLE) / m)) OVER (PARTITION BY stream ORDER BY span ROWS UNBOUNDED PRECEDING) AS d FROM steps)
 SELECT s.stream, CAST(g.x AS INT) AS x, CAST(g.x * 15 AS BIGINT) AS cache_size, CAST(coalesce(sum(f.k), 0) AS DOUBLE) AS hits, CAST(coalesce(sum(f.k), 0) AS DOUBLE) / s.m AS hit_rate, s.m AS m
 FROM sizes s CROSS JOIN range(1, {P + 1}) g(x) LEFT JOIN far f ON f.stream = s.stream AND greatest(1, ceil(round(f.d, 9) / 15)) <= g.x GROUP BY s.stream, g.x, s.m"""))
add("coarse_time_S1", on("S1", lambda r: baseline.coarse_time_curve(r, 20, 15, P)), "WITH all_req AS (" + workloads.sql("S1") + """), units AS (SELECT stream, (t - 1) // 20 AS unit, block, min(t) AS first_t, count(*) AS k FROM all_req GROUP BY 1, 2, 3), sizes AS (SELECT stream, count(*) AS m FROM all_req GROUP BY stream),
 again AS (SELECT stream, sum(k - 1) AS again FROM units GROUP BY stream), req AS (SELECT stream, block, row_number() OVER (PARTITION BY stream ORDER BY first_t) AS t FROM units)""" + DIST + f"""
 SELECT s.stream, CAST(g.x AS INT) AS x, CAST(g.x * 15 AS BIGINT) AS cache_size, CAST(count(d.t) + max(a.again) AS DOUBLE) AS hits, CAST(count(d.t) + max(a.again) AS DOUBLE) / s.m AS hit_rate, s.m AS m
 FROM sizes s JOIN again a ON a.stream = s.stream CROSS JOIN range(1, {P + 1}) g(x) LEFT JOIN dist d ON d.stream = s.stream AND d.d <= g.x * 15 GROUP BY s.stream, g.x, s.m""")
def space_sql(grid: str) -> str:
    """The published formulas with their constants as 1, in the published parameters."""
    each = "(log2(n) + log2(m)) * 4 * p * p / (eps * eps)"
    formulas = {"exact": "n * (log2(n) + log2(m))", "log": "m * log2(n)", "per_window": f"ceil(m / ceil(n / p::DOUBLE)) * {each}", "pruned": f"p / eps * {each}", "stamped": "p * p * log2(n) * log2(m) * 3 * log2(m) / (eps * eps)", "main": "p * p * log2(n) * log2(m) * log2(m) / (eps * eps)", "lower_additive": "least(p * p + 1 / (eps * eps) + log2(n), n)", "lower_multiplicative": "n"}
    return f"WITH grid(p, eps, n, m) AS ({grid}) " + " UNION ALL ".join(f"SELECT p::INT AS p, eps::DOUBLE AS eps, n::BIGINT AS n, m::BIGINT AS m, '{k}' AS method, round(({f.replace('eps', 'eps::DOUBLE').replace('log2(n)', 'log2(n::DOUBLE)').replace('log2(m)', 'log2(m::DOUBLE)')})::DOUBLE, 2) AS bits FROM grid" for k, f in formulas.items())


MEASURED_SQL = {"S1": "SELECT count(DISTINCT user_id) AS n, count(*) AS m FROM events", "S5": "SELECT count(DISTINCT o_custkey) AS n, count(*) AS m FROM orders"}
add("space_table", lambda s, d: space.table(s, [(p, eps, *experiments.measured_sizes(s, d, "S1")) for p, eps in ((24, 0.05), (10, 0.1))]).withColumn("bits", F.round("bits", 2)), space_sql(f"SELECT p, eps, n, m FROM (VALUES (24, 0.05), (10, 0.1)) a(p, eps), ({MEASURED_SQL['S1']}) c"))
add("required_eps_S1", on("S1", lambda r: guarantee.required_eps(exact.curve(r, p=P, even=True), approx.curve(r, p=P, eps=0.1))))
def both_sql(wid: str, body: str) -> str:
    """Exact and windowed curves side by side: e and a."""
    w, exact_points = width(P), points_sql(P, width(P))
    starts = windowed_sql(w).removeprefix(PREV).replace("dist AS", "wdist AS")
    return with_req(wid, "").replace("\n", "") + DIST + starts + f", e AS ({exact_points}), a AS ({exact_points.replace('LEFT JOIN dist', 'LEFT JOIN wdist')}) " + body


add("vertical_windowed_S1", on("S1", lambda r: guarantee.vertical(exact.curve(r, p=P), _windowed(r, P)).select("stream", F.round("largest", 9).alias("largest"), F.round("mean", 9).alias("mean"), F.round("rms", 9).alias("rms"))),
    both_sql("S1", "SELECT stream, round(max(abs(a.hit_rate - e.hit_rate)), 9) AS largest, round(avg(abs(a.hit_rate - e.hit_rate)), 9) AS mean, round(sqrt(avg((a.hit_rate - e.hit_rate) * (a.hit_rate - e.hit_rate))), 9) AS rms FROM e JOIN a USING (stream, x) GROUP BY stream"))
add("horizontal_windowed_S1", on("S1", lambda r: guarantee.horizontal(exact.curve(r, p=P), _windowed(r, P))),
    both_sql("S1", """, steps AS (SELECT stream, 0 AS ex, 0.0 AS c, (SELECT hit_rate FROM e WHERE x = 1) AS c_next FROM sizes UNION ALL SELECT stream, x, hit_rate, lead(hit_rate) OVER (PARTITION BY stream ORDER BY x) FROM e),
 moves AS (SELECT a.stream, a.x, min(greatest(0, ex - a.x, a.x - ex - 1)) AS shift FROM a JOIN steps s ON s.stream = a.stream AND a.hit_rate >= s.c - 1e-9 AND (s.c_next IS NULL OR a.hit_rate <= s.c_next + 1e-9) GROUP BY a.stream, a.x)
 SELECT stream, CAST(max(shift) AS INT) AS shift FROM moves GROUP BY stream""").replace(") , steps", "), steps"))  # fmt: skip
add("partition_S10", on("S10", lambda r: apply.partition(exact.curve(r, p=P), 20)))
add("phases_G5", on("G5", lambda r: apply.phases(r, 6000, 5, 100).select("stream", "phase", F.round("moved", 9).alias("moved"))),
    "WITH whole AS (" + workloads.sql("G5") + """), req AS (SELECT CAST((t - 1) // 6000 AS VARCHAR) AS stream, (t - 1) % 6000 + 1 AS t, block FROM whole), sizes AS (SELECT stream, count(*) AS m FROM req GROUP BY stream)""" + DIST
    + f", curve AS ({points_sql(5, '100')}) SELECT 'all' AS stream, CAST(b.stream AS BIGINT) AS phase, round(sum(abs(b.hit_rate - a.hit_rate)), 9) AS moved FROM curve a JOIN curve b ON CAST(b.stream AS BIGINT) = CAST(a.stream AS BIGINT) + 1 AND a.x = b.x GROUP BY b.stream")
add("locality_S5", on("S5", lambda r: apply.summary(reuse.distance(r))), dist_sql("S5", "SELECT stream, avg(d) AS mean_d, quantile_cont(d, 0.5) AS median_d, avg(CASE WHEN r IS NULL THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END) AS cold_share FROM dist GROUP BY stream"))
add("knee_S5", on("S5", lambda r: apply.knee(exact.curve(r, p=P))), curve_cte("S5", """, gains AS (SELECT stream, x, hit_rate - coalesce(lag(hit_rate) OVER (PARTITION BY stream ORDER BY x), 0) AS gain FROM curve),
 drops AS (SELECT stream, x, gain - lead(gain) OVER (PARTITION BY stream ORDER BY x) AS fall FROM gains) SELECT stream, x FROM drops WHERE fall IS NOT NULL QUALIFY row_number() OVER (PARTITION BY stream ORDER BY round(fall, 9) DESC, x) = 1""").replace(") , gains", "), gains"))
add("adaptive_points_S5", on("S5", lambda r: apply.adaptive_points(exact.curve(r, p=100), 10)))
add("multiplicative_witness", lambda s, d: apply.multiplicative_witness(workloads.build(s, d, "G6a"), workloads.build(s, d, "G6b")), "SELECT * FROM (VALUES ('fresh', 0.0::DOUBLE), ('member', 1.0::DOUBLE)) v(\"case\", hits)")
for _name, _make in experiments.ALL.items():
    add(f"experiment_{_name}", _make, space_sql(f"SELECT p, eps, n, m FROM (VALUES (4), (10), (24)) a(p), (VALUES (0.05), (0.1), (0.2)) b(eps), ({MEASURED_SQL['S1']} UNION ALL {MEASURED_SQL['S5']}) c") if _name == "bounds_table" else None)

# ---------------------------------------------------------------- relational operators

def events(s, d, cols=None):
    return tables.table(s, d, "events", cols)


add("op_scan", lambda s, d: tables.table(s, d, "lineitem", ["l_partkey", "l_suppkey"]), "SELECT l_partkey, l_suppkey FROM lineitem")
for _fmt in ("csv", "json", "orc", "parquet"):
    add(f"op_files_{_fmt}", partial(experiments.file_round_trip, fmt=_fmt), "SELECT event_id, user_id, event_type FROM events")
add("op_literal", lambda s, d: tables.literal(s, workloads.HAND).join(tables.table(s, d, "part", ["p_partkey", "p_size"]), F.col("block") == F.col("p_partkey")).select("stream", "t", "block", "p_size"),
    f"SELECT stream, t, block, p_size FROM ({workloads.sql('G7')}) JOIN part ON block = p_partkey")
add("op_write_curve", experiments.curve_round_trip, curve_sql("S10", P, "x, hits"))
add("op_sketch_merge", experiments.sketch_round_trip, cells_sql("S1") + " SELECT stream, copy, row, col, stamp FROM cells")
add("op_requests", on("S1", lambda r: r), workloads.sql("S1"))
add("op_filter", lambda s, d: ops.filter_requests(tables.table(s, d, "part"), F.col("p_size").between(5, 20) & F.col("p_type").isin("PROMO", "STANDARD", "SMALL") | F.col("p_name").like("%1%") & ~F.col("p_brand").eqNullSafe("Brand#11")).select("p_partkey"),
    "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'STANDARD', 'SMALL') OR p_name LIKE '%1%' AND p_brand IS DISTINCT FROM 'Brand#11'")
add("op_time_slice", lambda s, d: ordinal.request_stream(ops.time_slice(events(s, d), F.lit(100).cast("long"), F.lit(500).cast("long"), "event_id"), "user_id", ["ts", "event_id"]),
    "SELECT 'all' AS stream, row_number() OVER (ORDER BY ts, event_id) AS t, user_id AS block FROM events WHERE event_id >= 100 AND event_id < 500")
add("op_dense_time_ranged", lambda s, d: workloads.numbered(s, d).select("event_id", "t"), "SELECT event_id, row_number() OVER (ORDER BY ts, event_id) AS t FROM events")
add("op_dense_time_windowed", lambda s, d: ordinal.dense_time_windowed(events(s, d), ["ts", "event_id"], ["event_type"]).select("event_id", "t"), "SELECT event_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS t FROM events")
add("op_encode_dense", lambda s, d: tables.encode(events(s, d), "event_type", "dense").select("event_id", "block"), "SELECT event_id, dense_rank() OVER (ORDER BY event_type) AS block FROM events")
add("op_encode_md5", lambda s, d: tables.encode(events(s, d), "event_type").select("event_id", "block"), "SELECT event_id, CAST('0x' || substr(md5(event_type), 1, 15) AS BIGINT) AS block FROM events")
add("op_encode_xx64", lambda s, d: tables.encode(events(s, d), "event_type", "xx64").select("event_id", "block"))
add("op_enrich", lambda s, d: ops.enrich(tables.table(s, d, "supplier", ["s_suppkey", "s_nationkey"]).withColumnRenamed("s_nationkey", "n_nationkey"), tables.table(s, d, "nation", ["n_nationkey", "n_name"]), "n_nationkey").select("s_suppkey", "n_name"), "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
_pair = lambda s, d: (tables.table(s, d, "orders", ["o_orderkey", "o_custkey"]).withColumnRenamed("o_orderkey", "k"), tables.table(s, d, "lineitem", ["l_orderkey", "l_partkey"]).withColumnRenamed("l_orderkey", "k"))
_joined = "SELECT o_orderkey AS k, o_custkey, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
add("op_join_merge", lambda s, d: ops.join_merge(*_pair(s, d), "k"), _joined)
add("op_join_hash", lambda s, d: ops.join_hash(*_pair(s, d), "k"), _joined)
add("op_range_join", on("S12", lambda r: reuse.range_pairs(r, 16)), prev_sql("S12", "SELECT a.stream, a.t, a.r, b.t AS s, b.block AS b FROM prev a JOIN req b ON a.stream = b.stream AND b.t >= a.r AND b.t < a.t WHERE a.r IS NOT NULL"))
add("op_grid", on("S10", lambda r: curves.grid(curves.request_count(r).select("stream"), 4)), with_req("S10", "SELECT stream, CAST(g.x AS INT) AS x FROM sizes, range(1, 5) g(x)"))
add("op_asof", lambda s, d: ops.asof(events(s, d, ["event_id", "ts", "user_id"]), events(s, d).where("event_type = 'purchase'").select("user_id", "ts", F.col("value").alias("last_value")), "ts", "user_id", "last_value").select("event_id", "last_value"),
    "SELECT e.event_id, p.value AS last_value FROM events e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts")
add("op_semi", on("S5", ops.reused_blocks), with_req("S5", "SELECT * FROM req WHERE block IN (SELECT block FROM req GROUP BY block HAVING count(*) > 1)"))
add("op_anti", on("S5", ops.cold_blocks), with_req("S5", "SELECT * FROM req WHERE block NOT IN (SELECT block FROM req GROUP BY block HAVING count(*) > 1)"))
add("op_outer", on("S1", lambda r: guarantee.compare(exact.curve(r, p=4), exact.curve(r, p=6)).select("stream", "x", "c", "c_hat")),
    with_req("S1", "").replace("\n", "") + DIST + f", a AS ({points_sql(4, width(4))}), b AS ({points_sql(6, width(6))}) SELECT coalesce(a.stream, b.stream) AS stream, coalesce(a.x, b.x) AS x, a.hit_rate AS c, b.hit_rate AS c_hat FROM a FULL JOIN b ON a.stream = b.stream AND a.x = b.x")
add("op_interval_join", lambda s, d: ops.near_requests(events(s, d), 3600), "SELECT a.user_id, a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 3600 SECONDS")
add("op_self_join", on("S1", reuse.previous_by_join), prev_sql("S1", "SELECT stream, t, block, r FROM prev"))
add("op_frequency", on("S3", ops.block_frequency), with_req("S3", "SELECT stream, block, count(*) AS requests FROM req GROUP BY stream, block"))
add("op_timeline", on("S12", lambda r: ops.block_timeline(r).select("stream", "block", F.array_join(F.col("times").cast("array<string>"), ",").alias("times"))), with_req("S12", "SELECT stream, block, string_agg(CAST(t AS VARCHAR), ',' ORDER BY t) AS times FROM req GROUP BY stream, block"))
add("op_distinct", on("S10", ops.distinct_blocks), with_req("S10", "SELECT stream, n FROM sizes"))
_broken = lambda how: lambda s, d: ops.hit_breakdown(_dims(s, d), 50, ["event_type", "day"], how)
_dims_sql = with_req("S1", "").replace("\n", "") + DIST + ", e AS (SELECT row_number() OVER (ORDER BY ts, event_id) AS t, event_type, CAST(date_part('dow', ts) AS BIGINT) AS day FROM events), j AS (SELECT * FROM dist JOIN e USING (t)) SELECT event_type, day, CAST(grouping(event_type, day) AS BIGINT) AS grouping, count(*) AS requests, round(avg(CASE WHEN d <= 50 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END), 9) AS hit_rate FROM j GROUP BY "
add("op_cube", _broken("cube"), _dims_sql + "CUBE (event_type, day)")
add("op_rollup", _broken("rollup"), _dims_sql + "ROLLUP (event_type, day)")


def _dims(s: SparkSession, d: str) -> DataFrame:
    at = workloads.numbered(s, d).select("t", "event_type", (F.dayofweek("ts") - 1).cast("long").alias("day"))
    return reuse.distance(workloads.build(s, d, "S1")).join(at, "t")


add("op_grouping_sets", lambda s, d: sqlfn.grouping_sets(_dims(s, d), 50), _dims_sql + "GROUPING SETS ((event_type), (day), ())")
add("op_pivot", on("S10", lambda r: curves.wide(exact.curve(r, p=3), 3)), curve_cte("S10", "SELECT stream, " + ", ".join(f"max(hits) FILTER (WHERE x = {x}) AS x{x}" for x in (1, 2, 3)) + " FROM curve GROUP BY stream", 3))
add("op_unpivot", on("S10", lambda r: curves.long(curves.wide(exact.curve(r, p=3), 3), 3)), curve_cte("S10", "SELECT stream, x, hits FROM curve", 3))
add("op_percentiles", on("S5", lambda r: ops.distance_percentiles(reuse.distance(r), [0.1, 0.5, 0.9])), dist_sql("S5", "SELECT stream, quantile_cont(d, 0.1) AS p10, quantile_cont(d, 0.5) AS p50, quantile_cont(d, 0.9) AS p90 FROM dist GROUP BY stream"))
add("op_weighted_rate", lambda s, d: ops.weighted_rate(reuse.distance(workloads.build(s, d, "S1")).join(workloads.numbered(s, d).select("t", "value"), "t"), 50, "value"),
    with_req("S1", "").replace("\n", "") + DIST + ", e AS (SELECT row_number() OVER (ORDER BY ts, event_id) AS t, CAST(value AS DECIMAL(18, 2)) AS v FROM events) SELECT stream, round(CAST(coalesce(sum(v) FILTER (WHERE d <= 50), 0) AS DOUBLE) / CAST(sum(v) AS DOUBLE), 9) AS weighted_rate FROM dist JOIN e USING (t) GROUP BY stream")
add("op_hits_at", on("S1", lambda r: ops.hits_at(reuse.distance(r), [10, 50])), dist_sql("S1", "SELECT stream, count(*) FILTER (WHERE d <= 10) AS hits_10, count(*) FILTER (WHERE d <= 50) AS hits_50 FROM dist GROUP BY stream"))
add("op_ranks", on("S5", ops.rank_blocks), with_req("S5", """, f AS (SELECT stream, block, count(*) AS requests FROM req GROUP BY stream, block)
 SELECT stream, block, requests, CAST(row_number() OVER s AS INT) AS rn, CAST(rank() OVER w AS INT) AS rk, CAST(dense_rank() OVER w AS INT) AS dr, CAST(ntile(4) OVER s AS INT) AS quarter, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd
 FROM f WINDOW w AS (PARTITION BY stream ORDER BY requests DESC), s AS (PARTITION BY stream ORDER BY requests DESC, block)""").replace("\n,", ","))
add("op_running", on("S10", lambda r: curves.running(curves.as_array(curves.histogram(reuse.distance(r), 15), 4)).select("stream", F.array_join(F.col("hits").cast("array<string>"), ",").alias("hits"))),
    dist_sql("S10", "SELECT stream, string_agg(CAST(n AS VARCHAR), ',' ORDER BY x) AS hits FROM (SELECT s.stream, x, count(d.t) AS n FROM sizes s CROSS JOIN range(1, 5) g(x) LEFT JOIN dist d ON d.stream = s.stream AND d.d <= x * 15 GROUP BY s.stream, x) GROUP BY stream"))
add("op_map", on("S12", lambda r: curves.as_map(curves.histogram(reuse.distance(r), 2)).select("stream", F.size(F.map_keys("h")).cast("long").alias("buckets"), F.size(F.map_filter("h", lambda k, v: v > 100)).cast("long").alias("large"))),
    dist_sql("S12", "SELECT stream, count(*) AS buckets, count(*) FILTER (WHERE h > 100) AS large FROM (SELECT stream, ceil(d / 2.0) AS b, count(*) AS h FROM dist WHERE d IS NOT NULL GROUP BY 1, 2) GROUP BY stream"))
add("op_range_frame", lambda s, d: ops.trailing_requests(events(s, d), 7200), "SELECT event_id, user_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7200 SECONDS PRECEDING AND CURRENT ROW) AS trailing FROM events")
add("op_window_edges", on("S12", partial(ops.window_edges, w=7)), with_req("S12", "SELECT DISTINCT stream, CAST(ceil(t / 7.0) AS BIGINT) AS win, first_value(block) OVER f AS first, nth_value(block, 2) OVER f AS second, last_value(block) OVER f AS last FROM req WINDOW f AS (PARTITION BY stream, ceil(t / 7.0) ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"))
add("op_sort", on("S12", ops.ordered), workloads.sql("S12"))
add("op_top_k", on("S3", lambda r: ops.hottest(r, 10)), with_req("S3", "SELECT block, count(*) AS requests FROM req GROUP BY block ORDER BY requests DESC, block LIMIT 10"))
add("op_top_k_per", on("S10", lambda r: ops.hottest(r, 3, "stream")), with_req("S10", "SELECT stream, block, requests, CAST(rank AS INT) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY stream ORDER BY requests DESC, block) AS rank FROM (SELECT stream, block, count(*) AS requests FROM req GROUP BY 1, 2)) WHERE rank <= 3"))
add("op_limit_offset", on("S12", lambda r: ops.head(r, "t", 10, 5)), with_req("S12", "SELECT * FROM req ORDER BY t LIMIT 10 OFFSET 5"))
add("op_hash_sample", on("S1", lambda r: baseline.keep(r, 0.25)), with_req("S1", f"SELECT stream, t, block FROM req WHERE ({hashing.PolyHash(2, 1).sql('block')}) % 1048576 < 262144"))
add("op_sets", on("S12", partial(ops.phase_sets, split=20)), with_req("S12", """, a AS (SELECT block FROM req WHERE t <= 20), b AS (SELECT block FROM req WHERE t > 20)
 SELECT 'union' AS kind, count(*) AS blocks FROM (FROM a UNION FROM b) UNION ALL SELECT 'union_all', count(*) FROM (FROM a UNION ALL FROM b) UNION ALL SELECT 'intersect', count(*) FROM (FROM a INTERSECT FROM b) UNION ALL SELECT 'intersect_all', count(*) FROM (FROM a INTERSECT ALL FROM b)
 UNION ALL SELECT 'except', count(*) FROM (FROM a EXCEPT FROM b) UNION ALL SELECT 'except_all', count(*) FROM (FROM a EXCEPT ALL FROM b) UNION ALL SELECT 'except_back', count(*) FROM (FROM b EXCEPT FROM a)""").replace("\n,", ","))
add("op_difference", on("G5", partial(ops.new_blocks, split=30_000)), with_req("G5", "SELECT stream, count(DISTINCT block) AS fresh FROM req WHERE t > 30000 AND block NOT IN (SELECT block FROM req WHERE t <= 30000) GROUP BY stream"))
add("op_difference_theta", on("G5", partial(ops.new_blocks, split=30_000, how="theta")))
add("op_tokens", lambda s, d: tables.tokens(tables.table(s, d, "conversations"), keep=["conv_id", "turn"]).groupBy("conv_id", "turn").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("token")).alias("letters")),
    r"SELECT conv_id, turn, count(*) AS n, CAST(sum(length(w)) AS BIGINT) AS letters FROM (SELECT conv_id, turn, unnest(regexp_extract_all(lower(text), '[^ \t\n\x0B\f\r]+')) AS w FROM conversations) GROUP BY conv_id, turn")
add("op_url_parts", lambda s, d: tables.url_parts(tables.table(s, d, "pages", ["page_id", "url"])).drop("url"), "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, length(url) AS url_length FROM pages")
add("op_time_parts", lambda s, d: ops.time_parts(events(s, d)), "SELECT event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour_start, epoch_us(ts) AS us, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS days, CAST(date_part('dow', ts) AS BIGINT) + 1 AS dow, CAST(date_part('hour', ts) AS BIGINT) AS hour FROM events")
add("op_scalars", lambda s, d: ops.scalars(tables.table(s, d, "orders")), """SELECT o_orderkey, CAST(ceil(o_totalprice / 1000) AS BIGINT) AS up, CAST(floor(o_totalprice / 1000) AS BIGINT) AS down, round(log2(o_totalprice), 6) AS lg, round(ln(o_totalprice), 6) AS ln,
 pow(CAST(o_custkey % 10 AS DOUBLE), 2.0) AS sq, CAST(bit_count(o_custkey) AS BIGINT) AS ones, o_custkey & 7 AS low, o_custkey >> 3 AS high, CASE WHEN o_totalprice > 100000 THEN 'large' WHEN o_totalprice > 10000 THEN 'middle' ELSE 'small' END AS class,
 nullif(o_custkey % 5, 0) AS maybe, coalesce(nullif(o_custkey % 5, 0), -1) AS surely FROM orders""")
add("op_json", lambda s, d: tables.event_props(events(s, d)).select("event_id", "k", "k_parsed"), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, CAST(json_extract(props, '$.k') AS BIGINT) AS k_parsed FROM events")
add("op_composite_key", lambda s, d: tables.table(s, d, "lineitem", ["l_partkey", "l_suppkey"]).withColumn("block", tables.composite_key("l_partkey", "l_suppkey")).groupBy().agg(F.count_distinct("block").alias("n")), "SELECT count(DISTINCT (l_partkey, l_suppkey)) AS n FROM lineitem")

# ---------------------------------------------------------------- functions for SQL users

add("op_hash_udf", on("S1", lambda r: r.select("stream", "t", sqlfn.poly_hash("block").alias("h"), sqlfn.trailing_zeros("block").alias("z"))), with_req("S1", f"SELECT stream, t, {hashing.PolyHash(4, 1).sql('block')} AS h, CAST(CASE WHEN block = 0 THEN 63 ELSE bit_count((block & -block) - 1) END AS INT) AS z FROM req"))
add("op_matrix_udaf", on("S1", sqlfn.packed_matrix))
add("op_points_udtf", on("S10", sqlfn.points_by_udtf), with_req("S10", "").replace("\n", "") + DIST + points_sql(4, "15", "x, hits"))
add("op_sql_surface", lambda s, d: sqlfn.sql_curve(s, workloads.build(s, d, "S1"), 15, P), with_req("S1", "").replace("\n", "") + DIST + points_sql(P, "15", "x, hits"))

# ---------------------------------------------------------------- streaming

for _name, (_make, _sql) in streaming.ALL.items():
    add(f"stream_{_name}", _make, _sql)
add("stream_curve_S1", streaming.curve_matches_batch)
