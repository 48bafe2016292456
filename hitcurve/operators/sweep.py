"""The sweep over suffixes: which window held the previous request, from changes of suffix counts alone."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.functions.hashing import PRIME
from hitcurve.operators import curves, reuse
from hitcurve.operators.reuse import earlier_greater, last_places
from hitcurve.operators.suffix import UNIT, EstimatorBank, ExactSuffixes, LogSuffix, StampedMatrix, window_chain
from hitcurve.storage import materialise

PAIRS = 1 << 19  # of suffixes and requests new to them that are looked at at once
TOGETHER = 1 << 16  # counts of suffixes after requests that are followed at once
SQUARE = 256  # requests of a window up to which all pairs are compared
PIECE = 1 << 18  # requests whose cells are held at once, and a window
HIST = "stream string, bucket int, h double"


def sweep(blocks: Iterable[int], store, w: int, p: int, on_request=None) -> np.ndarray:
    """Histogram of buckets 0..p+1 (millionths) of one stream, in order, over any suffix store.

    A request adds, for each pair of neighbouring suffixes, the difference of their
    changes at the older one's bucket, and what its own window's change leaves to 1 at
    that window's bucket. Bucket 0 takes what estimates say of empty suffixes, bucket
    p + 1 what lies beyond p.
    """
    if on_request is None and isinstance(store, ExactSuffixes) and not store.begun:
        return sweep_gaps(blocks, store, w, p)
    if on_request is None and hasattr(store, "first_seen") and not store.begun:
        return sweep_windows(blocks, store, w, p)
    hist = np.zeros(p + 2, np.int64)
    before = np.zeros(0)
    for t, b in enumerate(blocks, 1):
        if (t - 1) % w == 0:
            before = np.append(before, 0.0)
        store.register(t, b)
        after = store.counts()
        x, change = np.rint(before * UNIT).astype(np.int64), np.rint(after * UNIT).astype(np.int64) - np.rint(before * UNIT).astype(np.int64)
        share = np.append(change[1:], UNIT) - change
        np.add.at(hist, np.minimum(-(-x // (w * UNIT)), p + 1), share)
        if on_request:
            on_request(t, before, after)
        before = after
        if getattr(store, "gap", None) is not None and t % w == 0:
            before = before[store.compact()]
    return hist


def replay(blocks: np.ndarray, start: int, store: StampedMatrix, w: int, p: int) -> np.ndarray:
    """The same sweep over a stamped matrix, for requests start, start + 1, ..., a window at a time.

    While a suffix stays in one bucket, its differences over a window add up to the
    difference of the window's ends. Only suffixes that change bucket or row, and the
    open window's own, are followed request by request.
    """
    hist = np.zeros(p + 2, np.int64)
    width, at, n = w * UNIT, 0, len(blocks)
    begun = ready = 0  # requests whose cells are at hand

    def bucket(x: np.ndarray) -> np.ndarray:
        return np.minimum(-(-x // width), p + 1)

    while at < n:
        t = start + at
        window = -(-t // w)
        if (t - 1) % w == 0:
            store.open(window)
        end = min(n, at + window * w - t + 1)
        if end > ready:
            begun, ready = at, min(n, end + PIECE // w * w)
            cells = store.cells_of(blocks[begun:ready])
        before, after, same, course = store.take(window, [c[at - begun : end - begun] for c in cells])
        change, first = after - before, bucket(before)
        share = np.append(change[1:], 0) - change
        still = same & (first == bucket(after))
        still[-1] = False
        np.add.at(hist, first[still], share[still])
        newer, of = np.arange(end - at + 1) * UNIT, len(before)
        moved = np.flatnonzero(~still)
        if len(moved) > 1 and 2 * len(moved) * (end - at + 1) <= TOGETHER:
            asked = np.unique(np.r_[moved, moved + 1])
            told = np.vstack([course.all(asked[:-1]), newer])  # the last one asked is what follows the open window
            mine, newer = told[np.searchsorted(asked, moved)], told[np.searchsorted(asked, moved + 1)]
            np.add.at(hist, bucket(mine[:, :-1]), np.diff(newer) - np.diff(mine))
            moved = moved[:0]
        for i in moved[::-1]:
            if of != i + 1:
                newer = course(i + 1)
            mine = course(i)
            np.add.at(hist, bucket(mine[:-1]), np.diff(newer) - np.diff(mine))
            newer, of = mine, i
        at = end
    return hist


def replay_sets(blocks: np.ndarray, store: StampedMatrix, w: int, p: int, monotone: bool = False) -> np.ndarray:
    """The same as replay() of a whole stream over an empty matrix, for streams of few blocks.

    A suffix's matrix follows from the set of its blocks, so each set's estimate is read
    from a matrix once. Neighbouring suffixes of one set and one count always change alike
    and are kept as one. The store doesn't keep greatest estimates itself; monotone does here.
    """
    names, at = np.unique(blocks, return_inverse=True)
    known, hist, width = {0: 0}, [0] * (p + 2), w * UNIT

    def estimate(members: int) -> int:
        if members not in known:
            store.clear()
            store.open(1)
            store.take(1, store.cells_of(names[[k for k in range(len(names)) if members >> k & 1]]))
            known[members] = int(store.values[0])
        return known[members]

    sets: list[int] = []  # of suffixes, oldest to newest
    counts: list[int] = []
    for t, k in enumerate(at.tolist()):
        if t % w == 0:
            kept = [i for i in range(len(sets)) if i + 1 == len(sets) or sets[i] != sets[i + 1] or counts[i] != counts[i + 1]]
            sets, counts = [sets[i] for i in kept] + [0], [counts[i] for i in kept] + [0]
        newer = UNIT
        for i in range(len(sets) - 1, -1, -1):
            x, new = counts[i], sets[i] | 1 << k
            change = 0
            if new != sets[i]:
                now = estimate(new)
                sets[i], counts[i] = new, max(x, now) if monotone else now
                change = counts[i] - x
            hist[min(-(-x // width), p + 1)] += newer - change
            newer = change
            if change == 0 and new == sets[i] and i and sets[i - 1] >> k & 1:
                break  # older suffixes hold the block too
    return np.array(hist, np.int64)


def sweep_windows(blocks: np.ndarray, store, w: int, p: int) -> np.ndarray:
    """The same as sweep() over a store with `first_seen`, a window at a time.

    A suffix's estimator changes only at blocks that it has not seen, those whose previous
    request is older than its start; between its changes its requests add nothing.
    """
    blocks = np.asarray(blocks, np.int64)
    hist, last = np.zeros(p + 2, np.int64), last_places(blocks)

    def bucket(x: np.ndarray) -> np.ndarray:
        return np.minimum(-(-x // (w * UNIT)), p + 1)

    for begin in range(0, len(blocks), w):
        part = blocks[begin : begin + w]
        n = len(part)
        store.open(begin + 1)
        before = np.rint(store.counts() * UNIT).astype(np.int64)
        # (suffix, place, count after) of every change, by suffix and place
        suffix, place, count = store.first_seen(part, last[begin : begin + n])
        count = np.rint(count * UNIT).astype(np.int64)
        size = len(before)
        old = np.empty(len(count), np.int64)
        heads = np.r_[True, suffix[1:] != suffix[:-1]] if len(suffix) else np.zeros(0, bool)
        old[1:], old[heads] = count[:-1], before[suffix[heads]]
        change = count - old
        np.subtract.at(hist, bucket(old), change)
        # of the next older suffix the bucket just before each change
        key = suffix * (n + 1) + place
        newer = np.flatnonzero(suffix > 0)
        at = np.searchsorted(key, key[newer] - (n + 1)) - 1
        held = (at >= 0) & (suffix[np.maximum(at, 0)] == suffix[newer] - 1) if len(suffix) else np.zeros(0, bool)
        np.add.at(hist, bucket(np.where(held, count[np.maximum(at, 0)], before[np.maximum(suffix[newer] - 1, 0)])), change[newer])
        # the open window's own requests
        own = np.flatnonzero(suffix == size - 1)
        at = np.searchsorted(place[own], np.arange(n)) - 1
        np.add.at(hist, bucket(np.where(at >= 0, count[own][np.maximum(at, 0)], before[-1]) if len(own) else np.full(n, before[-1])), UNIT)
        if hasattr(store, "queries"):
            store.queries += (n - 1) * size
        if getattr(store, "gap", None) is not None and n == w:
            store.compact()
    return hist


def sweep_gaps(blocks: np.ndarray, store: ExactSuffixes, w: int, p: int) -> np.ndarray:
    """The same as sweep() over exact counts, a window at a time.

    All suffixes that don't hold a request's previous one change by one, so its share lies
    with the newest that holds it; of its count, what exceeds p w is all one bucket.
    """
    blocks = np.asarray(blocks, np.int64)
    hist, last = np.zeros(p + 2, np.int64), last_places(blocks)
    for begin in range(0, len(blocks), w):
        store.open(begin + 1)
        x = store.newest(p * w)
        held = store.take(last[begin : begin + w])
        at = held - (store.size - len(x))
        near = np.flatnonzero(at >= 0)
        if len(near):
            # since the window's start a suffix gained the requests whose newest holder is older
            if len(held) <= SQUARE:
                gained = ((held < held[near, None]) & (np.arange(len(held)) < near[:, None])).sum(axis=1)
            else:
                gained = earlier_greater(store.size - held)[near]
            np.add.at(hist, np.minimum(-(-(x[at[near]] + gained) // w), p + 1), UNIT)
        hist[-1] += UNIT * (np.count_nonzero(held >= 0) - len(near))
        if store.gap is not None and len(held) == w:
            store.compact()
    return hist


def sweep_suffixes(blocks: np.ndarray, bank: EstimatorBank, w: int, p: int) -> np.ndarray:
    """The same as sweep() over an empty bank without a gap, some suffixes at a time and each over the whole stream, without keeping estimators.

    A suffix's estimates follow from the first requests of blocks since its start, whatever
    other suffixes do, so a piece of suffixes and the next older one tell what the piece adds.
    All in all there are as many pairs as windows times blocks, at most.
    """
    m, last, x = len(blocks), last_places(blocks), blocks % PRIME
    hist, windows = np.zeros(p + 2, np.int64), -(-m // w)
    size = max(1, min(1 << 14, PAIRS // max(1, int((last < 0).sum()))))
    empty = np.rint(bank.read(np.zeros((1, bank.rows), np.int64)) * UNIT).astype(np.int64)[0]

    def bucket(x: np.ndarray) -> np.ndarray:
        return np.minimum(-(-x // (w * UNIT)), p + 1)

    for low in range(0, windows, size):
        first, high = max(low - 1, 0), min(windows, low + size)
        t = np.flatnonzero(last[first * w :] < (high - 1) * w) + first * w
        # each request is new to the suffixes from begin on, up to its own window's
        begin = np.maximum(first, last[t] // w + 1)
        times = np.maximum(np.minimum(high - 1, t // w) - begin + 1, 0)
        suffix = np.repeat(begin - (np.cumsum(times) - times), times) + np.arange(int(times.sum()))
        order = np.argsort((suffix - first).astype(np.int16), kind="stable")
        suffix, place, count = bank.whole(first, high, suffix[order], np.repeat(t, times)[order], x)
        count = np.rint(count * UNIT).astype(np.int64)
        key = suffix * (m + 1) + place

        def before(suffixes: np.ndarray, places: np.ndarray, suffix=suffix, count=count, key=key) -> np.ndarray:
            """Counts of suffixes just before places."""
            at = np.searchsorted(key, suffixes * (m + 1) + places) - 1
            return np.where((at >= 0) & (suffix[np.maximum(at, 0)] == suffixes), count[np.maximum(at, 0)], empty)

        mine = np.flatnonzero(suffix >= low)
        old = before(suffix[mine], place[mine])
        change = count[mine] - old
        np.subtract.at(hist, bucket(old), change)
        older = suffix[mine] > 0
        np.add.at(hist, bucket(before(suffix[mine][older] - 1, place[mine][older])), change[older])
        # the requests of the windows themselves
        own = np.arange(low * w, min(m, high * w))
        np.add.at(hist, bucket(before(own // w, own)), UNIT)
    return hist


def run(req: DataFrame, store: Callable[[], object] | str, w: int, p: int) -> DataFrame:
    """(stream, bucket, h): the sweep, one task for each stream. store makes a store, or is "log"."""
    make = (lambda: LogSuffix(w)) if store == "log" else store

    def one(pdf):
        import pandas as pd

        blocks, made = pdf.sort_values("t")["block"].to_numpy(np.int64), make()
        hist = sweep_suffixes(blocks, made, w, p) if isinstance(made, EstimatorBank) and made.gap is None and made.degree else sweep(blocks, made, w, p)
        return pd.DataFrame({"stream": pdf["stream"].iloc[0], "bucket": np.arange(p + 2, dtype=np.int32), "h": hist / UNIT})

    return req.groupBy("stream").applyInPandas(one, HIST)


def windowed_distance(req: DataFrame, w: int) -> DataFrame:
    """(stream, t, d): distinct blocks since the start of the window of the previous request, null if there is none.

    What the sweep sees with exact counts, without sweeping: one dominance count with
    window starts as queries against previous times as data.
    """
    back = materialise(reuse.previous(req), "previous")
    start = (F.ceil(F.col("r") / w) - 1) * w + 1
    counted = reuse.dominance(back.select("stream", "t", F.col("r").alias("y"), (start - 1).alias("q"))).drop("q")
    return back.join(counted, ["stream", "t"], "left").select("stream", "t", F.when(F.col("r").isNotNull(), F.col("t") - start - F.col("n")).alias("d"))


def exact_windowed(req: DataFrame, w: int, p: int) -> DataFrame:
    """(stream, bucket, h): the histogram of the sweep with exact counts, in closed form."""
    return curves.histogram(windowed_distance(req, w), w, p)


def telescoped(req: DataFrame, w: int, p: int) -> DataFrame:
    """(stream, x, hits): each window's whole contribution at once, from the first time its suffix exceeds x w.

    Window i adds its length up to then, plus the next suffix's count then, less its
    own. With exact counts a suffix first exceeds k at the request that brings its
    (k + 1)-th distinct block, the (k + 1)-th first occurrence since the window's start.
    """

    def one(pdf):
        import pandas as pd

        pdf = pdf.sort_values("t")
        blocks = pdf["block"].to_numpy()
        m = len(blocks)
        most = np.arange(1, p + 1) * w
        hits = np.zeros(p)
        # first occurrences since the next window's start, in order: no count beyond p w + 1 is asked for
        held, newer = blocks[:0], np.zeros(0, np.int64)
        for start in range((m - 1) // w * w + 1, 0, -w):
            part = blocks[start - 1 : start - 1 + w]
            candidates, times = np.concatenate([part, held]), np.concatenate([np.arange(start, start + len(part)), newer])
            first = np.sort(np.unique(candidates, return_index=True)[1])[: p * w + 1]
            held, mine = candidates[first], times[first]
            # counts at time T are of requests before T
            crossing = np.where(most < len(mine), mine[np.minimum(most, len(mine) - 1)] + 1, m + 1)
            hits += np.minimum(w, crossing - start) + np.searchsorted(newer, crossing) - np.searchsorted(mine, crossing)
            newer = mine
        return pd.DataFrame({"stream": pdf["stream"].iloc[0], "x": np.arange(1, p + 1, dtype=np.int32), "hits": hits})

    return req.groupBy("stream").applyInPandas(one, "stream string, x int, hits double")


def boundary(counts: DataFrame, sizes: DataFrame, w: int, p: int) -> DataFrame:
    """(stream, bucket, h) from suffix counts at window ends only (stream, win, at, x).

    The pair (i, i+1) of suffixes adds, for window c, the difference of their changes
    over it, at the bucket of suffix i at the window's start; window c itself adds its
    length less its own count. One more point of horizontal error than the full sweep.
    """
    ends = Window.partitionBy("stream", "win").orderBy("at")
    moved = counts.withColumn("x", F.col("x").cast("double")).withColumn("start", F.coalesce(F.lag("x").over(ends), F.lit(0.0))).withColumn("change", F.col("x") - F.col("start"))
    older = Window.partitionBy("stream", "at").orderBy("win")
    paired = moved.withColumn("newer", F.lead("change").over(older)).join(sizes.select("stream", "m"), "stream")
    length = F.least(F.lit(w), F.col("m") - (F.col("at") - 1) * w)
    share = F.when(F.col("win") < F.col("at"), F.col("newer") - F.col("change")).otherwise(length - F.col("change"))
    b = F.least(F.ceil(F.col("start") / w), F.lit(p + 1)).cast("int")
    return paired.groupBy("stream", b.alias("bucket")).agg(F.sum(share).alias("h"))


def boundary_by_gaps(gaps: DataFrame, sizes: DataFrame, w: int, p: int) -> DataFrame:
    """(stream, bucket, h) as boundary(), from estimates of the gaps themselves (stream, win, at, x, gap).

    What a pair of suffixes adds over a window is how much its gap shrinks, so one
    estimate of a set difference stands for a difference of two estimates.
    """
    ends = Window.partitionBy("stream", "win").orderBy("at")
    moved = gaps.withColumn("start", F.coalesce(F.lag("x").over(ends), F.lit(0.0))).withColumn("gap_before", F.lag("gap").over(ends)).join(sizes.select("stream", "m"), "stream")
    length = F.least(F.lit(w), F.col("m") - (F.col("at") - 1) * w)
    # the open window's own gap is its whole count, and begins at what its requests could add
    share = F.when(F.col("win") < F.col("at"), F.col("gap_before") - F.col("gap")).otherwise(length - F.col("gap"))
    b = F.least(F.ceil(F.col("start") / w), F.lit(p + 1)).cast("int")
    return moved.groupBy("stream", b.alias("bucket")).agg(F.sum(share).alias("h"))


def boundary_exact(req: DataFrame, w: int, p: int) -> DataFrame:
    """(stream, bucket, h) as boundary() with exact counts, in closed form: rows grow with the requests, not with pairs of windows.

    A pair (i, i+1) adds over a window the blocks of that window whose last earlier window
    is i, so each block of a window is one question, for the distinct blocks from its last
    window up to the window's start. Windows bring at most w blocks each, so no bucket up to
    the one of all windows but the last is skipped; those without mass have a row too.
    """
    sizes = curves.request_count(req)
    chain = materialise(window_chain(req, w), "window-chain")
    asked = chain.where("prev_win IS NOT NULL").groupBy("stream", ((F.col("prev_win") - 1) * w + 1).alias("lo"), ((F.col("win") - 1) * w + 1).alias("hi")).agg(F.count(F.lit(1)).alias("k"))
    asked = materialise(asked, "window-pairs")
    counted = reuse.distinct_between(req, asked).join(asked, ["stream", "lo", "hi"])
    moved = counted.select("stream", F.least(F.ceil(F.col("x") / w), F.lit(p + 1)).cast("int").alias("bucket"), F.col("k").cast("long").alias("h"))
    # requests beyond the first of a block in a window
    held = chain.groupBy("stream").agg(F.count(F.lit(1)).alias("held"), F.max("win").alias("last"))
    own = held.join(sizes.select("stream", "m"), "stream").select("stream", F.lit(0).alias("bucket"), (F.col("m") - F.col("held")).alias("h"))
    before = chain.join(held.select("stream", "last"), "stream").where("win < last AND prev_win IS NULL").groupBy("stream").agg(F.count(F.lit(1)).alias("x"))
    empty = before.select("stream", F.explode(F.sequence(F.lit(1), F.least(F.ceil(F.col("x") / w), F.lit(p + 1)).cast("int"))).alias("bucket"), F.lit(0).cast("long").alias("h"))
    return moved.unionByName(own).unionByName(empty).groupBy("stream", "bucket").agg(F.sum("h").cast("double").alias("h"))
