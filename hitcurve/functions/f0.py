"""Distinct-count estimators: bit matrices, read-outs, native sketches."""

from __future__ import annotations

import math
from typing import Protocol

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.functions.hashing import HashColumns, hash_pair, trailing_zeros_of

FULL = 0.7  # occupancy up to which a row is read
READOUTS = ("max_row", "mean_row", "coverage", "coverage_hash")
LOG_MEAN_CONSTANT = 0.39701  # of the arithmetic mean of greatest rows, many columns


class F0Estimator(Protocol):
    """Values in, distinct count out."""

    def insert(self, value: int) -> None: ...
    def query(self) -> float: ...


class ExactCount:
    def __init__(self) -> None:
        self.seen: set = set()

    def insert(self, value: int) -> None:
        self.seen.add(value)

    def query(self) -> float:
        return float(len(self.seen))


class NoisyCount(ExactCount):
    """A deterministic estimate within [1, 1 + alpha] of the truth, monotone; for tests of the error bands."""

    def __init__(self, alpha: float, salt: int = 0) -> None:
        super().__init__()
        self.alpha, self.salt, self.best = alpha, salt, 0.0

    def query(self) -> float:
        x = len(self.seen)
        share = ((x * 2654435761 + self.salt * 40503) % 1000) / 1000
        self.best = max(self.best, x * (1 + self.alpha * share))
        return min(self.best, x * (1 + self.alpha))


def coverage_table(columns: int, rows: int) -> np.ndarray:
    """(rows, columns + 1): the estimate for each row and number of occupied columns, inverting balls into bins."""
    t = np.minimum(np.arange(columns + 1), columns - 0.5)
    one = math.log1p(-1 / columns) if columns > 1 else -math.log(2)
    return np.log1p(-t / columns)[None, :] / one * (2.0 ** np.arange(rows))[:, None]


def hash_coverage_table(columns: int, rows: int) -> np.ndarray:
    """The same for columns with a hash function each: row 0 holds no information, others invert the share of set columns."""
    share = np.minimum(np.arange(columns + 1), columns - 0.5) / columns
    table = np.zeros((rows, columns + 1))
    for row in range(1, rows):
        table[row] = np.log1p(-share) / math.log1p(-(2.0**-row))
    return table


class BitMatrix:
    """M[row, col] = 1 once some item with at least that many trailing zeros fell on the column."""

    def __init__(self, rows: int = 32, columns: int = 1024, readout: str = "coverage", seed: int = 1, degree: int = 4, copies: int = 1) -> None:
        if readout not in READOUTS:
            raise ValueError(f"unknown readout {readout}")
        self.rows, self.columns, self.readout, self.copies = rows, 1 if readout == "max_row" else columns, readout, copies
        self.greatest = np.full((copies, self.columns), -1)
        if readout == "coverage_hash":
            self.hashes = [HashColumns(seed, c, columns, degree) for c in range(copies)]
        else:
            self.hashes = [hash_pair(seed, c, degree) for c in range(copies)]
        self.table = hash_coverage_table(self.columns, rows) if readout == "coverage_hash" else coverage_table(self.columns, rows)

    def insert_many(self, values: np.ndarray) -> None:
        values = np.unique(np.asarray(values, np.int64))
        for c in range(self.copies):
            if self.readout == "coverage_hash":
                for part in np.array_split(values, max(1, len(values) * self.columns >> 22)):
                    np.maximum(self.greatest[c], self.hashes[c].greatest(part, self.rows - 1).max(axis=0, initial=-1), out=self.greatest[c])
            else:
                row, col = self.hashes[c]
                np.maximum.at(self.greatest[c], col.values(values) % self.columns, trailing_zeros_of(row.values(values), self.rows - 1))

    def insert(self, value: int) -> None:
        self.insert_many(np.array([value]))

    def merge(self, other: BitMatrix) -> None:
        np.maximum(self.greatest, other.greatest, out=self.greatest)

    def query(self) -> float:
        return float(np.median([self._read(g) for g in self.greatest]))

    def _read(self, greatest: np.ndarray) -> float:
        if greatest.max() < 0:
            return 0.0
        if self.readout == "max_row":
            return float(2 ** greatest.max())
        if self.readout == "mean_row":
            return LOG_MEAN_CONSTANT * self.columns * 2.0 ** (greatest + 1).mean()
        occupied = (greatest[None, :] >= np.arange(self.rows)[:, None]).sum(axis=1)
        fits = occupied <= math.floor(FULL * self.columns)
        row = int(np.argmax(fits)) if fits.any() else self.rows - 1
        return float(self.table[row, occupied[row]])


def one_sided(estimate: float, alpha: float) -> float:
    """Turn [1 - a, 1 + a] into [1, (1 + a) / (1 - a)] of the truth."""
    return estimate / (1 - alpha)


def check_properties(make, values: list[int]) -> dict[str, int]:
    """Violations of consistency, idempotency and monotonicity over a run of inserts."""
    found = {"consistency": 0, "idempotency": 0, "monotonicity": 0}
    e, before = make(), 0.0
    for v in values:
        e.insert(v)
        now = e.query()
        found["consistency"] += e.query() != now
        found["monotonicity"] += now < before
        e.insert(v)
        found["idempotency"] += e.query() != now
        before = now
    return found


def native(req: DataFrame, kind: str) -> DataFrame:
    """(stream, estimate): Spark's own distinct counters over a whole stream."""
    estimate = {
        "approx": lambda: F.approx_count_distinct("block", 0.02).cast("double"),
        "hll": lambda: F.hll_sketch_estimate(F.hll_sketch_agg("block", F.lit(12))).cast("double"),
        "theta": lambda: F.theta_sketch_estimate(F.theta_sketch_agg("block", F.lit(14))).cast("double"),
    }[kind]()
    return req.groupBy("stream").agg(estimate.alias("estimate"))
