"""Suffix stores: for every window start, the number of distinct blocks requested since."""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable
from itertools import repeat
from typing import Protocol

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.functions.f0 import FULL, LOG_MEAN_CONSTANT, ExactCount, coverage_table, hash_coverage_table
from hitcurve.functions.hashing import PRIME, HashColumns, hash_pair, modulo_prime, trailing_zeros_of, with_cells
from hitcurve.storage import materialise

LARGEST = 1e12
COMPACT_FROM = 256
UNION_LG = 12  # of Spark's unions of sketches, unless told
FLAT = 1 << 22  # pairs of suffixes and requests looked at at once
UNIT = 1_000_000  # counts and histogram mass are kept in millionths, so that sums don't depend on their order


class SuffixStore(Protocol):
    """Requests are registered in order; counts() gives one count for each live window start, oldest first."""

    def register(self, t: int, block: int) -> None: ...
    def suffix_count(self, t0: int) -> float: ...
    def counts(self) -> np.ndarray: ...


class LogSuffix:
    """The whole log; counts on demand."""

    def __init__(self, w: int) -> None:
        self.w, self.log = w, []

    def register(self, t: int, block: int) -> None:
        if t != len(self.log) + 1:
            raise ValueError("requests come in order, one at a time")
        self.log.append(block)

    def suffix_count(self, t0: int) -> float:
        return float(len(set(self.log[t0 - 1 :])))

    def counts(self) -> np.ndarray:
        windows = math.ceil(len(self.log) / self.w)
        out, seen, i = np.zeros(windows), set(), windows - 1
        for t in range(len(self.log), 0, -1):
            seen.add(self.log[t - 1])
            if t == i * self.w + 1:
                out[i] = len(seen)
                i -= 1
        return out

    def size_bytes(self) -> int:
        return 8 * len(self.log)


class EstimatorPerWindow:
    """One estimator for each window start; every block goes into all that live."""

    def __init__(self, w: int, make: Callable[[], object] = ExactCount) -> None:
        self.w, self.make, self.live, self.starts, self.inserts = w, make, [], [], 0

    def register(self, t: int, block: int) -> None:
        if (t - 1) % self.w == 0:
            self.live.append(self.make())
            self.starts.append(t)
        for e in self.live:
            e.insert(block)
        self.inserts += len(self.live)

    def suffix_count(self, t0: int) -> float:
        return self.live[self.starts.index(t0)].query()

    def counts(self) -> np.ndarray:
        return np.array([e.query() for e in self.live])

    def size_bytes(self) -> int:
        return sum(getattr(e, "greatest", np.zeros(len(getattr(e, "seen", ())))).nbytes for e in self.live)


class EstimatorBank:
    """A bit matrix for each window start, each with hash functions of its own, all updated at once; pruned like PrunedEstimators if a gap is given.

    The same as EstimatorPerWindow over BitMatrix estimators whose seeds are seed,
    seed + 1, ..., by the order of their windows.
    """

    def __init__(self, w: int, rows: int = 24, columns: int = 256, seed: int = 1, degree: int = 4, gap: float | None = None) -> None:
        self.w, self.rows, self.columns, self.seed, self.degree, self.gap = w, rows, columns, seed, degree, gap
        self.begun = self.inserts = self.queries = self.most_live = self.size = 0
        self.greatest = np.zeros((0, columns), np.int8)  # of the slots that windows take
        self.free: list[int] = []
        # of the live windows, with room for more: (starts, slots, cells occupied of each row, coefficients)
        self.room = (np.zeros(16, np.int64), np.zeros(16, np.int64), np.zeros((16, rows), np.int64), np.zeros((16, 2, degree), np.int64))
        self.table, self.full = coverage_table(columns, rows), FULL * columns

    @property
    def starts(self) -> np.ndarray:
        return self.room[0][: self.size]

    live = starts

    @property
    def slots(self) -> np.ndarray:
        return self.room[1][: self.size]

    @property
    def occupied(self) -> np.ndarray:
        return self.room[2][: self.size]

    @property
    def drawn(self) -> np.ndarray:
        """(2, degree, windows)"""
        return np.moveaxis(self.room[3][: self.size], 0, 2)

    def open(self, t: int) -> None:
        """Begin the window that starts at t."""
        if not self.free:
            room = len(self.greatest)
            self.greatest = np.concatenate([self.greatest, np.empty((max(16, room), self.columns), np.int8)])
            self.free = list(range(len(self.greatest) - 1, room - 1, -1))
        slot = self.free.pop()
        self.greatest[slot] = -1
        if self.size == len(self.room[0]):
            self.room = tuple(np.concatenate([a, np.zeros_like(a)]) for a in self.room)
        for held, value in zip(self.room, (t, slot, 0, self.hashes_of(self.begun)), strict=True):
            held[self.size] = value
        self.size += 1
        self.begun += 1
        self.most_live = max(self.most_live, self.size)

    def hashes_of(self, window: int) -> np.ndarray:
        """Coefficients (2, degree) of the row and column hash of a window, by its number from 0."""
        return np.array([h.coefficients for h in hash_pair(self.seed + window, 0, self.degree)])

    def whole(self, first: int, high: int, suffix: np.ndarray, place: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(suffix, place, count after) of every change of the estimators of windows first to high - 1 over the whole stream, without state.

        suffix and place tell, in order, which requests (blocks x, modulo PRIME) are new to which suffix.
        """
        drawn, of = np.stack([self.hashes_of(i) for i in range(first, high)], axis=2), suffix - first
        x, value = x[place], np.zeros((2, len(place)), np.int64)
        for k in range(self.degree):
            value *= x
            value += drawn[:, k, of]
            modulo_prime(value)
        row, col = trailing_zeros_of(value[0], self.rows - 1), value[1] % self.columns
        order, prior = risen(of * self.columns + col, row, np.full(len(row), -1), self.rows)
        suffix, row = suffix[order], row[order]
        taken, heads, sizes = self._taken(suffix, prior, row)
        taken -= np.repeat(np.concatenate([np.zeros((1, self.rows), taken.dtype), taken])[heads], sizes, axis=0)
        return suffix, place[order], self.read(taken)

    def _taken(self, suffix: np.ndarray, prior: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(cells taken of each row, summed over all changes so far; where suffixes begin; their numbers of changes)."""
        rows = np.arange(self.rows)
        taken = np.cumsum((rows > prior[:, None]) & (rows <= row[:, None]), axis=0, dtype=np.int32)
        heads = np.flatnonzero(np.r_[True, suffix[1:] != suffix[:-1]][: len(suffix)])
        return taken, heads, np.diff(np.r_[heads, len(suffix)])

    def first_seen(self, blocks: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Register requests of the open window; (suffix, place, count after) where an estimator's matrix changes.

        last holds the place in the stream, from 0, of the previous request of each block, -1 for none.
        """
        found = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        starts, slots, occupied, drawn = self.starts, self.slots, self.occupied, self.drawn
        self.inserts += len(blocks) * self.size
        # each request is new to the suffixes from begin on
        begin = np.searchsorted(starts, last + 1, side="right")
        size = min(1 << 14, max(1, FLAT // max(1, len(blocks))))
        for low in range(int(begin.min(initial=self.size)), self.size, size):
            high = min(self.size, low + size)
            times = np.maximum(high - np.maximum(begin, low), 0)
            suffix = np.repeat(np.maximum(begin, low) - (np.cumsum(times) - times), times) + np.arange(int(times.sum()))
            order = np.argsort((suffix - low).astype(np.int16), kind="stable")
            suffix, place = suffix[order], np.repeat(np.arange(len(blocks)), times)[order]
            x, value = blocks[place] % PRIME, np.zeros((2, len(place)), np.int64)
            for k in range(self.degree):
                value = (value * x + drawn[:, k, suffix]) % PRIME
            row, col = trailing_zeros_of(value[0], self.rows - 1), value[1] % self.columns
            keep = row > self.greatest[slots[suffix], col]
            suffix, place, row, col = suffix[keep], place[keep], row[keep], col[keep]
            order, prior = risen(suffix * self.columns + col, row, self.greatest[slots[suffix], col], self.rows)
            suffix, place, row, col = suffix[order], place[order], row[order], col[order]
            taken, heads, sizes = self._taken(suffix, prior, row)
            base = np.concatenate([np.zeros((1, self.rows), np.int64), taken])[heads] if len(heads) else np.zeros((0, self.rows), np.int64)
            taken = taken + np.repeat(occupied[suffix[heads]] - base, sizes, axis=0)
            np.maximum.at(self.greatest, (slots[suffix], col), row.astype(np.int8))
            ends = np.r_[heads[1:], len(suffix)][: len(heads)] - 1
            occupied[suffix[ends]] = taken[ends]
            found.append((suffix, place, self.read(taken)))
        return tuple(np.concatenate([f[i] for f in found]) for i in range(3))

    def read(self, occupied: np.ndarray) -> np.ndarray:
        fits = occupied <= self.full
        row = np.where(fits.any(axis=1), np.argmax(fits, axis=1), self.rows - 1)
        return self.table[row, occupied[np.arange(len(row)), row]]

    def register(self, t: int, block: int) -> None:
        if (t - 1) % self.w == 0:
            self.open(t)
        x, value, drawn = block % PRIME, np.zeros((2, self.size), np.int64), self.drawn
        for k in range(self.degree):
            value = (value * x + drawn[:, k]) % PRIME
        row, col = trailing_zeros_of(value[0], self.rows - 1), value[1] % self.columns
        old = self.greatest[self.slots, col]
        higher = np.flatnonzero(row > old)
        rows = np.arange(self.rows)
        self.occupied[higher] += (rows > old[higher, None]) & (rows <= row[higher, None])
        self.greatest[self.slots[higher], col[higher]] = row[higher]
        self.inserts += len(row)

    def counts(self) -> np.ndarray:
        self.queries += self.size
        return self.read(self.occupied)

    def suffix_count(self, t0: int) -> float:
        return float(self.counts()[np.searchsorted(self.starts, t0)])

    def compact(self) -> list[int]:
        kept = redundant_dropped(self.counts(), self.gap)
        if len(kept) < self.size:
            gone = np.ones(self.size, bool)
            gone[kept] = False
            self.free += self.slots[gone].tolist()
            for held in self.room:
                held[: len(kept)] = held[kept]
            self.size = len(kept)
        return kept

    def size_bytes(self) -> int:
        return self.most_live * (self.columns + 8 * self.rows + 16 * self.degree)


def risen(cell: np.ndarray, row: np.ndarray, held: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, greatest before): where a cell's row is above all earlier ones of that cell, and above what it held."""
    order = np.argsort(cell, kind="stable")
    cell, height = cell[order], row[order]
    first = np.r_[True, cell[1:] != cell[:-1]][: len(cell)]
    group = np.cumsum(first)
    top = np.maximum.accumulate(group * (rows + 1) + height) - group * (rows + 1)
    prior = np.r_[0, top[:-1]][: len(cell)]
    prior[first] = held[order][first]
    above = height > prior
    order, prior = order[above], prior[above]
    back = np.argsort(order)
    return order[back], prior[back]


def redundant_dropped(x: np.ndarray, gap: float) -> list[int]:
    """Places of suffix counts, oldest to newest, without middle ones whose neighbours differ by at most gap."""
    dropped = np.zeros(len(x), bool)
    j = 0
    for i in (np.flatnonzero(x[:-2] - x[2:] <= gap) + 1).tolist():
        if i <= j:
            continue
        j = i
        while j < len(x) - 1 and x[i - 1] - x[j + 1] <= gap:
            dropped[j] = True
            j += 1
    return np.flatnonzero(~dropped).tolist()


class PrunedEstimators(EstimatorPerWindow):
    """The same, but at window ends a middle suffix goes when its neighbours' counts differ by at most gap.

    Gaps between neighbouring suffixes never grow, so what was dropped stays
    redundant; exact counts with gap = w keep the one-point band, estimates take a
    gap of eps * w.
    """

    def __init__(self, w: int, gap: float, make: Callable[[], object] = ExactCount) -> None:
        super().__init__(w, make)
        self.gap, self.most_live = gap, 0

    def register(self, t: int, block: int) -> None:
        super().register(t, block)
        self.most_live = max(self.most_live, len(self.live))

    def compact(self) -> list[int]:
        """Drop redundant suffixes, oldest to newest; returns the places kept."""
        kept = redundant_dropped(self.counts(), self.gap)
        self.live = [self.live[i] for i in kept]
        self.starts = [self.starts[i] for i in kept]
        return kept


class ExactSuffixes:
    """Exact counts of suffixes, pruned like PrunedEstimators if a gap is given, without sets.

    Held as the gaps between the counts of neighbouring suffixes, the newest one's own count
    last: a request adds one to the last and takes one from that of the newest suffix that
    holds its previous request, so nothing else is looked at.
    """

    def __init__(self, w: int, gap: float | None = None) -> None:
        self.w, self.gap = w, gap
        self.begun = self.inserts = self.most_live = self.size = 0
        self.opened, self.gaps = np.zeros(64, np.int64), np.zeros(64, np.int64)
        self.touched = np.zeros(0, np.int64)  # suffixes whose gaps fell since the last compaction

    @property
    def starts(self) -> np.ndarray:
        return self.opened[: self.size]

    def open(self, t: int) -> None:
        if self.size == len(self.opened):
            self.opened, self.gaps = (np.concatenate([a, np.zeros_like(a)]) for a in (self.opened, self.gaps))
        self.opened[self.size], self.gaps[self.size] = t, 0
        self.size += 1
        self.begun += 1
        self.most_live = max(self.most_live, self.size)

    def newest(self, most: int) -> np.ndarray:
        """Counts of the newest suffixes, oldest first, back to one of more than most if there is one."""
        k = 64
        while True:
            x = np.cumsum(self.gaps[max(0, self.size - k) : self.size][::-1])[::-1]
            if k >= self.size or x[0] > most:
                return x
            k *= 2

    def take(self, last: np.ndarray) -> np.ndarray:
        """Register requests of the open window; for each the newest suffix that holds its previous one, at place last, or -1."""
        held = self.starts.searchsorted(last + 1, side="right") - 1
        self.touched = held[held >= 0] if not len(self.touched) else np.r_[self.touched, held[held >= 0]]
        self.inserts += len(last) * self.size
        self.gaps[self.size - 1] += len(last)
        np.subtract.at(self.gaps, held[held >= 0], 1)
        return held

    def counts(self) -> np.ndarray:
        return np.cumsum(self.gaps[: self.size][::-1])[::-1].astype(np.float64)

    def compact(self) -> None:
        """As redundant_dropped(); only where a gap fell, and before the open window, can a suffix have become redundant."""
        gaps, end, j, gone = self.gaps, self.size - 1, 0, []
        near = np.concatenate([self.touched, self.touched + 1, [end - 1]])
        near = near[(near > 0) & (near < end)]
        self.touched = self.touched[:0]
        for i in np.unique(near[gaps[near - 1] + gaps[near] <= self.gap]).tolist():
            if i <= j:
                continue
            j = i
            while j < end and gaps[i - 1] + gaps[j] <= self.gap:
                gaps[i - 1] += gaps[j]
                gone.append(j)
                j += 1
        for j in reversed(gone):
            for held in (self.opened, gaps):
                held[j : self.size - 1] = held[j + 1 : self.size]
            self.size -= 1

    def size_bytes(self) -> int:
        return 8 * int(self.counts().sum())


class StampedMatrix:
    """One matrix for all windows: a cell holds the last window that set it.

    Thresholding the stamps at a window gives that window's bit matrix. Suffixes
    between two neighbouring stamps are equal, so only distinct stamps and the windows
    begun since are kept as suffixes: memory follows the cells, not the requests. The
    stamps alone are the state: a matrix made from them goes on as the first would,
    unless `monotone` keeps each suffix's greatest estimate, which stamps don't hold.

    readout "coverage": one hash picks a block's column, another its row.
    "coverage_hash": every column has a hash function of its own, and a block sets
    cells in all of them.
    """

    w = 1  # of register()

    def __init__(self, rows: int, columns: int, copies: int = 1, seed: int = 1, degree: int = 4, monotone: bool = False, shrink: float = 0.0, clip_to: int | None = None, stamps: np.ndarray | None = None, expected_windows: int = 256, readout: str = "coverage") -> None:
        if readout not in ("coverage", "coverage_hash"):
            raise ValueError(f"a stamped matrix has no read-out {readout}")
        self.rows, self.columns, self.copies, self.readout = rows, columns, copies, readout
        own = readout == "coverage_hash"
        self.hashes = [HashColumns(seed, c, columns, degree) if own else hash_pair(seed, c, degree) for c in range(copies)]
        self.stamps = np.zeros((copies, rows, columns), np.int64) if stamps is None else stamps.copy()
        self.shrink, self.clip_to, self.monotone = shrink, clip_to, monotone
        table = (hash_coverage_table if own else coverage_table)(columns, rows)
        self.table = np.rint(np.minimum(table / (1 - shrink), LARGEST if clip_to is None else clip_to) * UNIT).astype(np.int64)
        self.full = math.floor(FULL * columns)
        seen = np.unique(self.stamps)
        self.names = [int(x) for x in seen[seen > 0]]
        self.room = max(16, len(self.names) + expected_windows)
        self.occupied = np.zeros((copies, rows, self.room), np.int32)
        self.values = np.zeros(self.room, np.int64)
        self.row = np.zeros((copies, self.room), np.int64)  # the row that is read, of each suffix; it only grows
        self.size = len(self.names)
        if self.size:
            for c in range(copies):
                for r in range(rows):
                    s = np.sort(self.stamps[c, r])
                    self.occupied[c, r, : self.size] = columns - np.searchsorted(s, self.names, side="left")
            self.values[: self.size] = self._read()
        self.queries = self.changes = self.inserts = self.most_live = self.drops = 0
        self.limit = max(COMPACT_FROM, 2 * self.size)

    def _read(self) -> np.ndarray:
        """Estimates of all suffixes: the lowest row that is not too full, inverted."""
        found = []
        place = np.arange(self.size)
        for c in range(self.copies):
            row = self.row[c, : self.size]
            taken = self.occupied[c, row, place]
            over = np.flatnonzero(taken > self.full)
            if len(over):
                fits = self.occupied[c][:, over] <= self.full
                row[over] = np.where(fits.any(axis=0), np.argmax(fits, axis=0), self.rows - 1)
                taken = self.occupied[c, row, place]
            found.append(self.table[row, taken])
        return self._median(found)

    def _median(self, found: list) -> np.ndarray:
        return found[0] if self.copies == 1 else np.sort(np.stack(found), axis=0)[self.copies // 2]

    def compact(self) -> None:
        """Drop suffixes that no stamp tells from the next newer one: both always change alike, so nothing is lost.

        Where greatest estimates are kept, both must also have come to the same one.
        """
        names = np.array(self.names)
        span = int(names[-1] - names[0]) + 2
        if span <= 4 * self.stamps.size:  # all stamps but 0 are names
            present = np.zeros(span, bool)
            present[np.maximum(self.stamps - (names[0] - 1), 0).ravel()] = True
            kept = np.flatnonzero(present[names - (names[0] - 1)])
        else:
            kept = np.flatnonzero(np.isin(names, np.unique(self.stamps)))
        if self.monotone:
            told = np.zeros(len(names), bool)
            told[kept] = told[-1] = True
            told[:-1] |= self.values[: self.size - 1] != self.values[1 : self.size]
            kept = np.flatnonzero(told)
        n = len(kept)
        self.occupied[:, :, :n], self.occupied[:, :, n : self.size] = self.occupied[:, :, kept], 0
        self.values[:n], self.values[n : self.size] = self.values[kept], 0
        self.row[:, :n], self.row[:, n : self.size] = self.row[:, kept], 0
        self.names, self.size = [self.names[i] for i in kept], n
        self.limit = max(COMPACT_FROM, 2 * n)

    def clear(self) -> None:
        """Forget all requests; the hashes stay."""
        for held in (self.stamps, self.occupied, self.values, self.row):
            held[:] = 0
        self.names, self.size = [], 0

    def open(self, window: int) -> None:
        """Begin a window: a suffix without requests."""
        if self.size >= self.limit:
            self.compact()
        if self.size == self.room:
            self.room *= 2
            self.occupied = np.concatenate([self.occupied, np.zeros_like(self.occupied)], axis=2)
            self.values = np.concatenate([self.values, np.zeros_like(self.values)])
            self.row = np.concatenate([self.row, np.zeros_like(self.row)], axis=1)
        self.names.append(window)
        self.size += 1
        self.most_live = max(self.most_live, self.size)

    def cells_of(self, blocks: np.ndarray) -> list:
        """For each copy, what `take` needs of the blocks: greatest rows and columns, or the blocks themselves."""
        if self.readout == "coverage_hash":
            return [blocks] * self.copies
        return [np.stack([trailing_zeros_of(h.values(blocks), self.rows - 1), g.values(blocks) % self.columns], axis=1) for h, g in self.hashes]

    def _firsts(self, c: int, cells: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(rows, columns, places): the cells of a copy that requests reach, and the first request to reach each."""
        n = len(cells)
        if self.readout == "coverage_hash":
            once = np.sort(np.unique(cells, return_index=True)[1])
            first = self.hashes[c].firsts(cells[once], self.rows - 1)
            rows, cols = np.nonzero(first < len(once))
            return rows, cols, once[first[rows, cols]]
        cols, at = np.unique(cells[:, 1], return_inverse=True)
        first = np.full(self.rows * len(cols), n)
        np.minimum.at(first, cells[:, 0] * len(cols) + at, np.arange(n))
        first = first.reshape(self.rows, len(cols))
        first = np.minimum.accumulate(first[::-1], axis=0)[::-1]
        rows, j = np.nonzero(first < n)
        return rows, cols[j], first[rows, j]

    def take(self, window: int, cells: list) -> tuple[np.ndarray, np.ndarray, np.ndarray, Callable[[int], np.ndarray]]:
        """Stamp the cells of requests of one window.

        Returns the counts of all suffixes before and after, whether each was read from the
        same rows throughout, and a function for a suffix's counts before, between and
        after the requests, whose `all` takes several suffixes. Only rows change a count's direction: from the same rows it
        never falls.
        """
        n, size = len(cells[0]), self.size
        names, changes = np.array(self.names), []
        before, row_before = self.values[:size].copy(), self.row[:, :size].copy()
        for c in range(self.copies):
            rows, cols, places = self._firsts(c, cells[c])
            old = self.stamps[c, rows, cols]
            new = old < window
            rows, cols, places = rows[new], cols[new], places[new]
            at = np.searchsorted(names, old[new], side="right")  # the first suffix for which the cell is new
            gained = np.bincount(rows * size + at, minlength=self.rows * size).reshape(self.rows, size)
            self.occupied[c, :, :size] += np.cumsum(gained, axis=1, dtype=np.int32)
            self.stamps[c, rows, cols] = window
            changes.append((rows, at, places))
            self.changes += len(rows)
        after = self._read()
        same = (row_before == self.row[:, :size]).all(axis=0)

        def course(i: int) -> np.ndarray:
            found = []
            for c, (rows, at, places) in enumerate(changes):
                low, high = row_before[c, i], self.row[c, i]
                mine = (at <= i) & (rows >= low) & (rows <= high)
                r, k = rows[mine] - low, places[mine] + 1
                steps = np.bincount(r * (n + 1) + k, minlength=(high - low + 1) * (n + 1)).reshape(-1, n + 1).cumsum(axis=1)
                taken = steps + (self.occupied[c, low : high + 1, i] - steps[:, -1])[:, None]
                if low == high:
                    found.append(self.table[low, taken[0]])
                else:
                    fits = taken <= self.full
                    row = np.where(fits.any(axis=0), np.argmax(fits, axis=0), high - low)
                    found.append(self.table[low + row, taken[row, np.arange(n + 1)]])
            counts = self._median(found)
            return np.maximum.accumulate(np.maximum(counts, before[i])) if self.monotone else counts

        def courses(of: np.ndarray) -> np.ndarray:
            """The same for suffixes in order, a row each."""
            found = []
            for c, (rows, at, places) in enumerate(changes):
                low, high = row_before[c, of], self.row[c, of]
                span, values = low * self.rows + high, np.empty((len(of), n + 1), np.int64)
                # suffixes that were read from the same rows look at those only
                for pair in np.unique(span).tolist():
                    (lo, hi), pick = divmod(pair, self.rows), np.flatnonzero(span == pair)
                    mine, which = np.flatnonzero((rows >= lo) & (rows <= hi)), of[pick]
                    j = np.searchsorted(which, at[mine])
                    mine, j = mine[j < len(which)], j[j < len(which)]
                    shape = (hi - lo + 1, len(which), n + 1)
                    steps = np.bincount(((rows[mine] - lo) * len(which) + j) * (n + 1) + places[mine] + 1, minlength=math.prod(shape)).reshape(shape).cumsum(axis=1).cumsum(axis=2)
                    taken = steps + (self.occupied[c, lo : hi + 1][:, which] - steps[:, :, -1])[:, :, None]
                    if lo == hi:
                        values[pick] = self.table[lo, taken[0]]
                        continue
                    fits = taken <= self.full
                    row = np.where(fits.any(axis=0), np.argmax(fits, axis=0), hi - lo)
                    values[pick] = self.table[lo + row, np.take_along_axis(taken, row[None], axis=0)[0]]
                found.append(values)
            counts = self._median(found)
            return np.maximum.accumulate(np.maximum(counts, before[of, None]), axis=1) if self.monotone else counts

        course.all = courses
        if self.monotone:
            after = np.maximum(after, before)
            for i in np.flatnonzero(~same):  # the greatest count may lie between
                after[i] = course(i)[-1]
        self.values[:size] = after
        self.queries += size
        self.inserts += n
        self.drops += int((after < before).sum())  # estimates that are less at the window's end than at its start
        return before, after, same, course

    def size_bytes(self) -> int:
        return self.stamps.size * 4

    def register(self, t: int, block: int) -> None:
        window = math.ceil(t / self.w)
        if (t - 1) % self.w == 0:
            self.open(window)
        self.take(window, self.cells_of(np.array([block])))

    def suffix_count(self, t0: int) -> float:
        return self.values[int(np.searchsorted(self.names, math.ceil(t0 / self.w)))] / UNIT

    def counts(self) -> np.ndarray:
        return self.values[: self.size] / UNIT


def window_chain(req: DataFrame, w: int) -> DataFrame:
    """(stream, block, win, prev_win, next_win): each block once in a window, with its neighbouring windows."""
    windowed = req.select("stream", "block", F.ceil(F.col("t") / w).alias("win")).distinct()
    turns = Window.partitionBy("stream", "block").orderBy("win")
    return windowed.select("stream", "block", "win", F.lag("win").over(turns).alias("prev_win"), F.lead("win").over(turns).alias("next_win"))


def exact_counts(req: DataFrame, w: int) -> DataFrame:
    """(stream, win, at, x): distinct blocks of the windows win..at, for every pair of windows.

    x is a count of last occurrences: a block counts in all suffixes up to the window of
    its last request. Rows grow with the square of the number of windows.
    """
    windowed = req.select("stream", F.ceil(F.col("t") / w).alias("win"), "block").distinct()
    nxt = windowed.withColumn("next_win", F.lead("win").over(Window.partitionBy("stream", "block").orderBy("win")))
    last = nxt.groupBy("stream", "win", "next_win").agg(F.count(F.lit(1)).alias("k"))
    wins = windowed.select("stream", "win").distinct()
    ends = wins.withColumnRenamed("win", "at")
    # blocks whose last request up to `at` lies in window `win`
    alive = last.join(ends, "stream").where("win <= at AND (next_win IS NULL OR next_win > at)").groupBy("stream", "at", "win").agg(F.sum("k").alias("k"))
    pairs = wins.join(ends, "stream").where("win <= at")
    filled = pairs.join(alive, ["stream", "at", "win"], "left")
    suffix = Window.partitionBy("stream", "at").orderBy(F.desc("win")).rowsBetween(Window.unboundedPreceding, 0)
    return filled.select("stream", "win", "at", F.sum(F.coalesce("k", F.lit(0))).over(suffix).alias("x"))


def window_sketches(req: DataFrame, w: int, kind: str = "theta", lg: int = 12) -> DataFrame:
    """(stream, win, sketch): a native sketch of the blocks of each window."""
    make = {"theta": F.theta_sketch_agg, "hll": F.hll_sketch_agg}[kind]
    return req.groupBy("stream", F.ceil(F.col("t") / w).alias("win")).agg(make("block", F.lit(lg)).alias("sketch"))


def span_sketches(sketches: DataFrame, kind: str = "theta") -> DataFrame:
    """(stream, win, at, sketch): the sketch of windows win..at, for every pair of windows; rows grow with the square of their number.

    Union is idempotent, so two overlapping spans make any run of windows: sketches of
    spans of 1, 2, 4, ... windows are built level by level, and each pair joins the span
    from its first window with the span up to its last.
    """
    union = {"theta": F.theta_union, "hll": F.hll_union}[kind]
    level = materialise(sketches.select("stream", F.col("win").cast("long").alias("win"), F.lit(0).alias("k"), "sketch"), "spans")
    spans, k = level, 0
    most = level.groupBy("stream").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    while 2 << k <= most:
        right = level.select("stream", (F.col("win") - (1 << k)).alias("win"), F.col("sketch").alias("right"))
        level = materialise(level.join(right, ["stream", "win"]).select("stream", "win", F.lit(k + 1).alias("k"), union("sketch", "right").alias("sketch")), "spans")
        spans, k = spans.unionAll(level), k + 1
    wins = sketches.select("stream", F.col("win").cast("long").alias("win"))
    pairs = wins.join(wins.withColumnRenamed("win", "at"), "stream").where("win <= at").withColumn("k", F.floor(F.log2(F.col("at") - F.col("win") + 1)).cast("int"))
    pairs = pairs.withColumn("second", F.col("at") - F.pow(F.lit(2), "k").cast("long") + 1)
    first = spans.withColumnRenamed("sketch", "a")
    last = spans.select("stream", F.col("win").alias("second"), "k", F.col("sketch").alias("b"))
    return pairs.join(first, ["stream", "win", "k"]).join(last, ["stream", "second", "k"]).select("stream", "win", "at", union("a", "b").alias("sketch"))


def sketched_counts(sketches: DataFrame, kind: str = "theta") -> DataFrame:
    """(stream, win, at, x): estimates for windows win..at, for every pair of windows."""
    estimate = {"theta": F.theta_sketch_estimate, "hll": F.hll_sketch_estimate}[kind]
    return span_sketches(sketches, kind).select("stream", "win", "at", estimate("sketch").cast("double").alias("x"))


def sketched_gaps(sketches: DataFrame) -> DataFrame:
    """(stream, win, at, x, gap): the same from theta sketches, and what a suffix holds that the next newer one doesn't, by their set difference."""
    spans = materialise(span_sketches(sketches, "theta"), "span-sketches")
    newer = spans.select("stream", (F.col("win") - 1).alias("win"), "at", F.col("sketch").alias("newer"))
    x = F.theta_sketch_estimate("sketch").cast("double")
    gap = F.when(F.col("newer").isNull(), x).otherwise(F.theta_sketch_estimate(F.theta_difference("sketch", "newer")).cast("double"))
    return spans.join(newer, ["stream", "win", "at"], "left").select("stream", "win", "at", x.alias("x"), gap.alias("gap"))


def sketch_ratios(req: DataFrame, w: int, lg: int = 12, alpha: float = 0.1, ranges: int | None = None) -> DataFrame:
    """(stream, n, low, high, outside) as guarantee.f0_ratio of exact_counts and sketched_counts, without a row or a sketch for each pair of windows.

    A theta sketch is the hashes below its threshold, and a union keeps the 2**UNION_LG
    least of its windows', so a pair's estimate follows from the hashes of its blocks. Each
    task takes a range of first windows, newest first, and keeps of what follows only the
    first occurrences, and of their hashes those that were among the least when they came:
    older starts never bring others back. Only windows of at most 2**lg requests, whose own
    sketches hold all their hashes, are taken.
    """
    if w > 1 << lg:
        raise ValueError("windows must fit their sketches")
    most = 1 << UNION_LG
    chain = window_chain(req, w)
    # a sketch of one block ends in its hash, low byte first
    one = req.select("stream", "block").groupBy("block").agg(F.theta_sketch_agg("block", F.lit(lg)).alias("sketch"))
    digits = F.concat(*[F.substring(F.hex("sketch"), 2 * i + 1, 2) for i in range(15, 7, -1)])
    hashes = one.select("block", F.conv(digits, 16, 10).cast("long").alias("hash"))
    hashed = materialise(chain.join(hashes, "block").select("stream", "win", "prev_win", "next_win", "hash"), "hashed-windows")
    sizes = hashed.groupBy("stream").agg(F.max("win").alias("last"))
    top = sizes.agg(F.max("last")).first()[0] or 1
    length = -(-top // (ranges or 2 * req.sparkSession.sparkContext.defaultParallelism))
    at = lambda c: F.floor((F.col(c) - 1) / length)
    # a window's blocks go to its own range, and to the earlier ones after which they come first
    dealt = hashed.join(sizes, "stream").withColumn("range", F.explode(F.sequence(F.coalesce(at("prev_win"), F.lit(0).cast("long")), at("win"))))

    def count(pdf):
        import pandas as pd

        first, last = int(pdf["range"].iloc[0]) * length + 1, int(pdf["last"].iloc[0])
        end = min(first + length - 1, last)
        win, value = pdf["win"].to_numpy(np.int64), pdf["hash"].to_numpy(np.int64)
        before, after = pdf["prev_win"].fillna(0).to_numpy(np.int64), pdf["next_win"].fillna(0).to_numpy(np.int64)
        later = np.flatnonzero((win > end) & (before <= end))
        later = later[np.argsort(win[later], kind="stable")]
        heads = np.zeros(last + 1, np.int64)  # first occurrences since the start, by window
        np.add.at(heads, win[later], 1)
        seen, marked = np.flatnonzero(heads), np.zeros(last + 1, bool)
        wins, held = win[later], value[later]
        kept, _, _ = least(held, wins, most)
        wins, held = wins[kept], held[kept]
        mine = np.flatnonzero(win <= end)
        mine = mine[np.argsort(win[mine], kind="stable")]
        bounds = np.searchsorted(win[mine], np.arange(first, end + 2))
        n, outside, low, high = 0, 0, math.inf, -math.inf
        for start in range(end, first - 1, -1):
            part = mine[bounds[start - first] : bounds[start - first + 1]]
            moved = after[part][after[part] > 0]
            np.subtract.at(heads, moved, 1)
            heads[start] = len(part)
            gone = np.unique(moved[heads[moved] == 0])
            seen = np.r_[start, np.delete(seen, np.searchsorted(seen, gone))]
            # copies of this window's blocks come first here
            marked[moved] = True
            copies = np.flatnonzero(marked[wins])
            marked[moved] = False
            stay = np.ones(len(held), bool)
            stay[copies[np.isin(held[copies], value[part])]] = False
            wins, held = np.r_[np.full(len(part), start), wins[stay]], np.r_[value[part], held[stay]]
            kept, since, limit = least(held, wins, most)
            wins, held = wins[kept], held[kept]
            # counts change only in the windows seen, and hold until the next of them
            x, until = np.cumsum(heads[seen]), np.diff(np.r_[seen, last + 1])
            found = x.astype(np.float64)
            over = np.searchsorted(since, seen, side="right") - 1
            beyond = x > most
            found[beyond] = np.floor(most * (2.0**63 / limit[over[beyond]]) + 0.5)
            ratio = found / x
            n += last - start + 1
            low, high = min(low, float(ratio.min())), max(high, float(ratio.max()))
            outside += int(until[(ratio < 1 - 1e-9) | (ratio > 1 + alpha + 1e-9)].sum())
        return pd.DataFrame({"stream": [pdf["stream"].iloc[0]], "n": [n], "low": [low], "high": [high], "out": [outside]})

    def ranges_of(batches):
        import pandas as pd

        key, parts = None, []
        for pdf in batches:
            for of, part in pdf.groupby(["stream", "range"], sort=False):
                if of != key and parts:
                    yield count(pd.concat(parts))
                    parts = []
                key = of
                parts.append(part)
        if parts:
            yield count(pd.concat(parts))

    tasks = int(req.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # ranges go round the tasks, as hashes of a few would not
    dealt = dealt.withColumn("task", F.pmod(F.xxhash64("stream") + F.col("range"), F.lit(tasks)).cast("int")).repartitionById(tasks, "task").drop("task")
    parts = dealt.sortWithinPartitions("stream", "range").mapInPandas(ranges_of, "stream string, n long, low double, high double, out long").where("n > 0")
    return parts.groupBy("stream").agg(F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high"), (F.sum("out") / F.sum("n")).alias("outside"))


def least(values: np.ndarray, wins: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(places, windows, limits): values that are among the most + 1 least so far when they come, in the order of wins; and from which windows on the (most + 1)-th least value is which."""
    if len(values) <= most:
        return np.arange(len(values)), np.zeros(0, np.int64), np.zeros(0, np.float64)
    heap = (-values[: most + 1]).tolist()
    heapq.heapify(heap)
    kept, at, limits = [np.arange(most + 1)], [wins[most : most + 1]], [-heap[0]]
    low = most + 1
    while low < len(values):
        # later values above the present limit never matter
        high = min(len(values), 2 * low)
        near = low + np.flatnonzero(values[low:high] < limits[-1])
        # what leaves is the limit so far, unless it is the value that came
        out = -np.array(list(map(heapq.heappushpop, repeat(heap), (-values[near]).tolist())), np.int64)
        came = out != values[near]
        if came.any():
            kept.append(near[came])
            at.append(wins[near[came]])
            limits += [*out[came][1:].tolist(), -heap[0]]
        low = high
    return np.concatenate(kept), np.concatenate(at), np.array(limits, np.float64)


def stamped_cells(req: DataFrame, w: int, columns: int, rows: int, copies: int = 1, seed: int = 1, degree: int = 4, readout: str = "coverage") -> DataFrame:
    """(stream, copy, row, col, stamp): the last window that set each cell, all rows up to a request's own."""
    if readout == "coverage_hash":
        # requests of a block in one window set the same cells
        once = req.select("stream", F.ceil(F.col("t") / w).alias("win"), "block").groupBy("stream", "block").agg(F.max("win").alias("win"))

        def stamp(batches):
            import pandas as pd

            hashes, key, held = [HashColumns(seed, c, columns, degree) for c in range(copies)], None, None

            def found():
                copy, row, col = np.nonzero(held)
                return pd.DataFrame({"stream": key, "copy": copy.astype(np.int32), "row": row.astype(np.int32), "col": col.astype(np.int32), "stamp": held[copy, row, col]})

            for pdf in batches:
                for stream, part in pdf.groupby("stream", sort=False):
                    if stream != key:
                        if held is not None:
                            yield found()
                        key, held = stream, np.zeros((copies, rows, columns), np.int64)
                    part = part.sort_values("win", ascending=False)
                    win = np.append(part["win"].to_numpy(np.int64), 0)
                    for c in range(copies):
                        # the first to reach a cell has the last window
                        np.maximum(held[c], win[hashes[c].firsts(part["block"].to_numpy(np.int64), rows - 1)], out=held[c])
            if held is not None:
                yield found()

        # a task holds the cells of one stream at a time
        stamps = once.sortWithinPartitions("stream").mapInPandas(stamp, "stream string, copy int, row int, col int, stamp long")
        return stamps.groupBy("stream", "copy", "row", "col").agg(F.max("stamp").alias("stamp"))
    hit = with_cells(req, columns, rows, copies, seed, degree).select("stream", F.ceil(F.col("t") / w).alias("win"), F.inline("cells"))
    own = hit.groupBy("stream", "copy", "row", "col").agg(F.max("win").alias("own"))
    down = own.select("stream", "copy", "col", "own", F.explode(F.sequence(F.lit(0), F.col("row"))).alias("row"))
    return down.groupBy("stream", "copy", "row", "col").agg(F.max("own").alias("stamp"))


def suffix_estimates(cells: DataFrame, columns: int, readout: str = "coverage", full: float = FULL) -> DataFrame:
    """(stream, copy, win, x): the estimate of each suffix, from stamps alone."""
    wins = cells.select("stream", F.col("stamp").alias("win")).distinct()
    seen = wins.join(cells, "stream").where("stamp >= win")
    if readout == "max_row":
        return seen.groupBy("stream", "copy", "win").agg(F.pow(F.lit(2.0), F.max("row")).alias("x"))
    if readout == "mean_row":
        # a set cell (row, col) stands for one more row of its column
        mean = F.count(F.lit(1)) / F.lit(columns)
        return seen.groupBy("stream", "copy", "win").agg(F.round(F.lit(LOG_MEAN_CONSTANT * columns) * F.pow(F.lit(2.0), mean), 6).alias("x"))
    occupied = seen.groupBy("stream", "copy", "win", "row").agg(F.count(F.lit(1)).alias("n"))
    lowest = occupied.where(F.col("n") <= math.floor(full * columns)).groupBy("stream", "copy", "win").agg(F.min_by("n", "row").alias("n"), F.min("row").alias("row"))
    one = math.log1p(-1 / columns) / F.pow(F.lit(2.0), "row") if readout == "coverage" else F.log(1 - F.pow(F.lit(2.0), -F.col("row")))
    return lowest.select("stream", "copy", "win", F.round(F.log(1 - F.col("n") / columns) / one, 6).alias("x"))


def merge(cells: DataFrame, more: DataFrame) -> DataFrame:
    """Stamps of two matrices of the same hashes: the larger of each cell."""
    keys = ["stream", "copy", "row", "col"]
    return cells.select(*keys, "stamp").unionByName(more.select(*keys, "stamp")).groupBy(*keys).agg(F.max("stamp").alias("stamp"))


def save(cells: DataFrame, path: str) -> None:
    cells.write.mode("overwrite").parquet(path)


def load(spark, path: str) -> DataFrame:
    return spark.read.parquet(path)
