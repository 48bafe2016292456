"""Portable hashes: polynomials over a prime field, trailing zeros, matrix cells.

The same integers come from Spark expressions, numpy and SQL.
"""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1
HASHED = 1 << 15  # hashes of many functions that are computed at once


class PolyHash:
    """A polynomial of the given degree minus one with random coefficients: that-many-wise independent."""

    def __init__(self, degree: int, seed: int) -> None:
        draw = random.Random(seed)
        self.coefficients = [draw.randrange(1, PRIME), *(draw.randrange(PRIME) for _ in range(degree - 1))]

    def column(self, x: Column) -> Column:
        x = F.pmod(x, F.lit(PRIME))
        value = F.lit(0).cast("long")
        for c in self.coefficients:
            value = F.pmod(value * x + F.lit(c).cast("long"), F.lit(PRIME).cast("long"))
        return value

    def values(self, x: np.ndarray) -> np.ndarray:
        x = np.asarray(x, np.int64) % PRIME
        value = np.zeros(len(x), np.int64)
        for c in self.coefficients:
            value = (value * x + c) % PRIME
        return value

    def sql(self, x: str) -> str:
        inner = f"((({x}) % {PRIME} + {PRIME}) % {PRIME})"
        text = "CAST(0 AS BIGINT)"
        for c in self.coefficients:
            text = f"(({text} * {inner} + {c}) % {PRIME})"
        return text


def trailing_zeros(h: Column, most: int) -> Column:
    """Trailing zero bits of h, at most `most` (also for 0)."""
    low = h.bitwiseAND(-h)
    return F.when(h == 0, F.lit(most)).otherwise(F.least(F.bit_count(low - 1), F.lit(most))).cast("int")


def trailing_zeros_of(h: np.ndarray, most: int) -> np.ndarray:
    zeros = np.bitwise_count((h & -h) - 1).astype(np.int64)
    zeros[h == 0] = most
    return np.minimum(zeros, most)


def modulo_prime(value: np.ndarray) -> np.ndarray:
    """value % PRIME in place, for 0 <= value < 2**62: the high bits of 2**31 - 1 times anything come back as low ones."""
    for _ in range(2):
        high = value >> 31
        value &= PRIME
        value += high
    value -= PRIME * (value >= PRIME)
    return value


class XxHash:
    """XXH64 of a long, as Spark's xxhash64 has it for seed 42, without its sign; no independence is proven of it."""

    def __init__(self, seed: int) -> None:
        self.seed = seed

    def values(self, x: np.ndarray) -> np.ndarray:
        # fixed values: the five primes of XXH64
        p1, p2, p3, p4, p5 = (np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
        turned = lambda v, n: (v << np.uint64(n)) | (v >> np.uint64(64 - n))
        with np.errstate(over="ignore"):
            h = np.uint64(self.seed) + p5 + np.uint64(8)
            h = turned(h ^ turned(np.asarray(x, np.int64).view(np.uint64) * p2, 31) * p1, 27) * p1 + p4
            h = (h ^ (h >> np.uint64(33))) * p2
            h = (h ^ (h >> np.uint64(29))) * p3
            h = h ^ (h >> np.uint64(32))
        return (h >> np.uint64(1)).view(np.int64)


def hash_pair(seed: int, copy: int, degree: int) -> tuple:
    """(row hash, column hash) of one copy: polynomials, or XXH64 for degree 0."""
    if degree == 0:
        return XxHash(seed * 1000 + 2 * copy), XxHash(seed * 1000 + 2 * copy + 1)
    return PolyHash(degree, seed * 1000 + 2 * copy), PolyHash(degree, seed * 1000 + 2 * copy + 1)


class HashColumns:
    """As many independent hash functions as columns; a block reaches a row of its own in every column."""

    def __init__(self, seed: int, copy: int, columns: int, degree: int) -> None:
        self.hashes = [PolyHash(degree, seed * 100_003 + copy * columns + j) for j in range(columns)]
        self.coefficients = np.array([h.coefficients for h in self.hashes], np.int64).T

    def greatest(self, blocks: np.ndarray, most: int) -> np.ndarray:
        """(blocks, columns): the greatest row of each block in each column."""
        found = np.empty((len(blocks), self.coefficients.shape[1]), np.int8)
        for low, rows in self._pieces(blocks, most):
            found[low : low + len(rows)] = rows
        return found

    def firsts(self, blocks: np.ndarray, most: int) -> np.ndarray:
        """(most + 1, columns): the place of the first block that reaches each cell, all rows up to its own; len(blocks) if none does."""
        n, columns = len(blocks), self.coefficients.shape[1]
        first, top = np.full((most + 1, columns), n), np.full(columns, -1, np.int8)
        for low, rows in self._pieces(blocks, most):
            # what isn't above all earlier pieces reaches nothing new
            at, col = np.divmod(np.flatnonzero(rows > top), columns)
            np.minimum.at(first, (rows[at, col], col), low + at)
            np.maximum(top, rows.max(axis=0), out=top)
        return np.minimum.accumulate(first[::-1], axis=0)[::-1]

    def _pieces(self, blocks: np.ndarray, most: int):
        """(place, rows) of some blocks at a time, few enough for a core's cache.

        Powers of a block are shared by the columns; three products of 62 bits and a remainder of 34 fit 64.
        """
        degree, columns = self.coefficients.shape
        x = (np.asarray(blocks, np.int64) % PRIME).astype(np.uint64)
        powers = [x]
        for _ in range(degree - 2):
            powers.append(powers[-1] * x % np.uint64(PRIME))
        drawn, prime, bits = self.coefficients.astype(np.uint64), np.uint64(PRIME), np.uint64(31)
        size = max(1, HASHED // columns)
        held, part = (np.empty((size, columns), np.uint64) for _ in range(2))
        for low in range(0, len(x), size):
            n = min(size, len(x) - low)
            value, other = held[:n], part[:n]
            value[:] = drawn[-1]
            for k in range(1, degree):
                np.multiply(powers[k - 1][low : low + n, None], drawn[-1 - k], out=other)
                value += other
                if k % 3 == 0 or k == degree - 1:
                    np.right_shift(value, bits, out=other)
                    value &= prime
                    value += other
            np.right_shift(value, bits, out=other)
            value &= prime
            value += other
            low_bits = value.astype(np.uint32)  # up to a few above PRIME
            low_bits += (low_bits + np.uint32(1)) >> np.uint32(31)
            low_bits &= np.uint32(PRIME)
            low_bits &= -low_bits
            low_bits -= np.uint32(1)
            rows = np.bitwise_count(low_bits)
            yield low, (np.minimum(rows, most) if most <= 32 else np.where(rows == 32, most, rows)).astype(np.int8)


def with_cells(req: DataFrame, columns: int, rows: int, copies: int = 1, seed: int = 1, degree: int = 4) -> DataFrame:
    """Add `cells`: for each copy the row (trailing zeros) and column of the block."""
    cells = []
    for c in range(copies):
        row_hash, col_hash = hash_pair(seed, c, degree)
        cells.append(F.struct(F.lit(c).alias("copy"), trailing_zeros(row_hash.column(F.col("block")), rows - 1).alias("row"), F.pmod(col_hash.column(F.col("block")), F.lit(columns)).cast("int").alias("col")))
    return req.withColumn("cells", F.array(*cells))
