"""Direct cache simulation: reference semantics of hits, inclusion and stacks."""

from __future__ import annotations

from collections import OrderedDict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.operators import reuse
from hitcurve.operators.reuse import last_places


def hit_flags(req_d: DataFrame, k: int) -> DataFrame:
    """(stream, t, hit): a request hits a cache of k blocks if its distance is at most k."""
    return req_d.select("stream", "t", F.coalesce(F.col("d") <= k, F.lit(False)).alias("hit"))


def simulate(req: DataFrame, ks: list[int]) -> DataFrame:
    """(stream, k, hits, m): replay of each stream with caches of the sizes ks, a task for each stream."""

    def run(pdf):
        import pandas as pd

        blocks = pdf.sort_values("t")["block"].tolist()
        out = []
        for k in ks:
            cache: OrderedDict = OrderedDict()
            hits = 0
            for b in blocks:
                if b in cache:
                    hits += 1
                    cache.move_to_end(b)
                else:
                    if len(cache) >= k:
                        cache.popitem(last=False)
                    cache[b] = None
            out.append((pdf["stream"].iloc[0], k, hits, len(blocks)))
        return pd.DataFrame(out, columns=["stream", "k", "hits", "m"])

    return req.groupBy("stream").applyInPandas(run, "stream string, k int, hits long, m long")


def stack_positions(req: DataFrame) -> DataFrame:
    """(stream, t, block, position): place in a move-to-front list, which is the reuse distance; null at first requests.

    The blocks before a block in the list are those moved to the front since, which are
    counted over the stream: searching the list takes as long as the list.
    """

    def run(pdf):
        import pandas as pd

        pdf = pdf.sort_values("t")
        r = last_places(pdf["block"].to_numpy())
        again = np.flatnonzero(r >= 0)
        places = pd.array(np.zeros(len(r), np.int64), "Int64")
        places[r < 0] = pd.NA
        places[again] = again - r[again] - reuse.earlier_greater(r[again])
        return pdf.assign(position=places)[["stream", "t", "block", "position"]]

    return req.groupBy("stream").applyInPandas(run, "stream string, t long, block long, position long")


def contents(req: DataFrame, k: int) -> DataFrame:
    """(stream, t, blocks): the cache of size k after each request."""

    def run(pdf):
        pdf = pdf.sort_values("t")
        cache: OrderedDict = OrderedDict()
        held = []
        for b in pdf["block"].tolist():
            cache.pop(b, None)
            cache[b] = None
            if len(cache) > k:
                cache.popitem(last=False)
            held.append(list(cache))
        return pdf.assign(blocks=held)[["stream", "t", "blocks"]]

    return req.groupBy("stream").applyInPandas(run, "stream string, t long, blocks array<long>")


def check_inclusion(req: DataFrame, ks: list[int]) -> DataFrame:
    """(stream, t, ok): at each step every smaller cache is inside the next larger one.

    All caches are replayed together, batch by batch; after a request only the blocks that
    came or went can change what a smaller cache holds beyond the larger one.
    """
    ks = sorted(ks)

    def run(batches):
        stream, caches, beyond = None, [], []
        for pdf in batches:
            oks = []
            for of, b in zip(pdf["stream"].tolist(), pdf["block"].tolist(), strict=True):
                if of != stream:
                    stream, caches, beyond = of, [OrderedDict() for _ in ks], [set() for _ in ks[1:]]
                moved = [b]
                for k, cache in zip(ks, caches, strict=True):
                    cache.pop(b, None)
                    cache[b] = None
                    if len(cache) > k:
                        moved.append(cache.popitem(last=False)[0])
                for i, out in enumerate(beyond):
                    for x in moved:
                        if x in caches[i] and x not in caches[i + 1]:
                            out.add(x)
                        else:
                            out.discard(x)
                oks.append(not any(beyond))
            yield pdf[["stream", "t"]].assign(ok=oks)

    dealt = req.select("stream", "t", "block").repartition("stream").sortWithinPartitions("stream", "t")
    return dealt.mapInPandas(run, "stream string, t long, ok boolean")


def stack_simulate(req: DataFrame, priority: str = "lru") -> DataFrame:
    """(stream, t, position): generic stack update for policies with inclusion, by the block's rank to stay.

    lru keeps the latest, mru the earliest, lfu the most requested (later on ties). At
    each place the block of higher rank stays and the other moves down, up to the
    place where the requested block was.
    """
    if priority not in ("lru", "mru", "lfu"):
        raise ValueError(f"unknown priority {priority}")

    def run(pdf):
        import pandas as pd

        pdf = pdf.sort_values("t")
        stack: list = []
        last: dict = {}
        times: dict = {}
        places = []
        for now, b in zip(pdf["t"].tolist(), pdf["block"].tolist(), strict=True):
            place = stack.index(b) + 1 if b in times else None
            places.append(place)
            times[b] = times.get(b, 0) + 1
            rank = {"lru": lambda x: last[x], "mru": lambda x: -last[x], "lfu": lambda x: (times[x], last[x])}[priority]
            if not stack:
                stack.append(b)
            elif place != 1:
                carried, stack[0] = stack[0], b
                end = place - 1 if place else len(stack)
                for i in range(1, end):
                    if rank(carried) > rank(stack[i]):
                        carried, stack[i] = stack[i], carried
                if place:
                    stack[end] = carried
                else:
                    stack.append(carried)
            last[b] = now
        return pdf.assign(position=pd.array(places, "Int64"))[["stream", "t", "block", "position"]]

    return req.groupBy("stream").applyInPandas(run, "stream string, t long, block long, position long")
