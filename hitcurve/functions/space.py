"""Space and work: published formulas with their constants as 1, and what runs measure."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession

METHODS = ("exact", "log", "per_window", "pruned", "stamped", "main")


def lower_bound_bits(p: int, eps: float, n: int) -> float:
    """What any one-pass algorithm with the guarantee needs; stated for p >= 3 and eps <= 1/5."""
    if p < 3 or not 0 < eps <= 0.2:
        raise ValueError("the bound holds for p >= 3 and 0 < eps <= 1/5")
    return min(p * p + eps**-2 + math.log2(n), n)


def bits(method: str, p: int, eps: float, n: int, m: int, delta: float | None = None) -> float:
    delta = delta or 1 / m**3
    alpha = eps / (2 * p)
    w = math.ceil(n / p)
    each = (math.log2(n) + math.log2(m)) / alpha**2  # one estimator
    formulas = {
        "exact": lambda: n * (math.log2(n) + math.log2(m)),
        "log": lambda: m * math.log2(n),
        "per_window": lambda: math.ceil(m / w) * each,
        "pruned": lambda: p / eps * each,
        "stamped": lambda: p**2 * math.log2(n) * math.log2(m) * math.log2(1 / delta) / eps**2,
        "main": lambda: p**2 * math.log2(n) * math.log2(m) ** 2 / eps**2,
    }
    return formulas[method]()


def table(spark: SparkSession, grid: list[tuple[int, float, int, int]]) -> DataFrame:
    """(p, eps, n, m, method, bits) over a grid of parameters, with both lower bounds."""
    rows = []
    for p, eps, n, m in grid:
        rows += [(p, eps, n, m, k, float(bits(k, p, eps, n, m))) for k in METHODS]
        rows += [(p, eps, n, m, "lower_additive", float(lower_bound_bits(p, eps, n))), (p, eps, n, m, "lower_multiplicative", float(n))]
    return spark.createDataFrame(rows, "p int, eps double, n long, m long, method string, bits double")


def measured(store) -> dict:
    """Bytes, live suffixes, suffix reads and inserts of a store after a run."""
    return {
        "bytes": int(store.size_bytes()),
        "live_suffixes": int(getattr(store, "most_live", getattr(store, "size", len(getattr(store, "live", ()))))),
        "queries": int(getattr(store, "queries", 0)),
        "inserts": int(getattr(store, "inserts", 0)),
    }
