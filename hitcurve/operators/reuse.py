"""Previous requests, suffix counts and reuse distances."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.storage import materialise

CHUNK = 1 << 20
LEAF_BITS, DIGIT_BITS = 16, 8
RANGE_ROWS = 1 << 19  # of a task of the dominance count
MERGE_LEAST, MERGE_BLOCKS = 1 << 16, 1024
COUNT_MOST = 1 << 19  # requests of a block of time of counted(), unless there would be more than MERGE_BLOCKS
METHODS = ("range_join", "first_occurrence", "fanout", "tree", "block_merge")


def previous(req: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """Add `r`, the last earlier time of the same block, null if none.

    A block's requests are cut into chunks of time: each chunk looks back within
    itself, and only one row for each block and chunk is stitched across chunks, so a
    hot block is no single task.
    """
    cut = req.withColumn("__chunk", F.floor(F.col("t") / chunk))
    inside = cut.withColumn("__r", F.lag("t").over(Window.partitionBy("stream", "block", "__chunk").orderBy("t")))
    lasts = cut.groupBy("stream", "block", "__chunk").agg(F.max("t").alias("__last"))
    before = lasts.withColumn("__before", F.lag("__last").over(Window.partitionBy("stream", "block").orderBy("__chunk"))).drop("__last")
    return inside.join(before, ["stream", "block", "__chunk"]).withColumn("r", F.coalesce("__r", "__before")).drop("__chunk", "__r", "__before")


def following(req: DataFrame) -> DataFrame:
    """Add `nxt`, the next time of the same block."""
    return req.withColumn("nxt", F.lead("t").over(Window.partitionBy("stream", "block").orderBy("t")))


def previous_by_join(req: DataFrame) -> DataFrame:
    """`r` by joining each occurrence to the one numbered one less; a cross-check of previous()."""
    numbered = req.withColumn("k", F.row_number().over(Window.partitionBy("stream", "block").orderBy("t")))
    earlier = numbered.select("stream", "block", (F.col("k") + 1).alias("k"), F.col("t").alias("r"))
    return numbered.join(earlier, ["stream", "block", "k"], "left").drop("k")


def last_places(blocks: np.ndarray) -> np.ndarray:
    """The place, from 0, of the previous request of each request's block, -1 for none."""
    last = np.full(len(blocks), -1)
    order = np.argsort(blocks, kind="stable")
    again = blocks[order[1:]] == blocks[order[:-1]]
    last[order[1:][again]] = order[:-1][again]
    return last


def earlier_greater(values: np.ndarray, is_data: np.ndarray | None = None) -> np.ndarray:
    """For each place, how many earlier data places hold a strictly greater value (values are non-negative).

    One stable pass for each bit: among places that agree on the higher bits, those
    with a zero count the data ones before them.
    """
    n = len(values)
    if n < 2:
        return np.zeros(n, np.int64)
    values = np.unique(values, return_inverse=True)[1]
    small = np.int32 if n < 1 << 30 else np.int64
    v, here, counts = values.astype(small), np.arange(n, dtype=small), np.zeros(n, small)
    at, data = here.copy(), None if is_data is None else is_data.astype(bool)
    for bit in range(max(1, int(values.max()).bit_length()) - 1, -1, -1):
        high = v >> (bit + 1)
        ones = (v >> bit & 1).astype(bool)
        zero = ~ones
        opens = np.r_[True, high[1:] != high[:-1]]
        head = np.flatnonzero(opens)
        sizes = np.diff(np.r_[head, n])
        zeros = np.cumsum(zero, dtype=small)
        before = np.r_[0, zeros[head[1:] - 1]].astype(small)
        rank = zeros - np.repeat(before, sizes)
        base = np.repeat(head.astype(small), sizes)
        # ones since the group's head
        above = here + 1 - base - rank
        if data is not None:
            seen = np.cumsum(ones & data, dtype=small)
            above = seen - np.repeat(np.r_[0, seen[head[1:] - 1]].astype(small), sizes)
        counts += np.where(zero, above, 0)
        # a group's zeros, then its ones, each in order
        held = np.diff(np.r_[before, zeros[-1]]).astype(small)
        place = np.where(zero, base + rank - 1, here - rank + np.repeat(held, sizes))
        for kept in (v, at, counts) if data is None else (v, at, counts, data):
            kept[place] = kept.copy()
    out = np.empty(n, np.int64)
    out[at] = counts
    return out


def dominance(points: DataFrame, leaf_bits: int = LEAF_BITS, digit_bits: int = DIGIT_BITS) -> DataFrame:
    """(stream, t, q, n): for rows (stream, t, y, q), how many rows of the stream at earlier times have y > q.

    Times are read as digits of base 2**digit_bits above leaves of 2**leaf_bits. Pairs
    in one leaf are counted there; other pairs are counted once, at the level where
    their times' digits first differ. There, rows of a parent are dealt by ranges of
    value and sorted; histograms of digits tell each range what the ranges above it
    hold, so tasks stay of one size however large a parent is. Rows with null q give
    no result, rows with null y count nowhere.
    """
    leaf = 1 << leaf_bits
    stored = materialise(points.select("stream", "t", "y", "q"), "dominance")
    top, n_rows = stored.agg(F.max("t"), F.count(F.lit(1))).first()
    ranges = max(stored.sparkSession.sparkContext.defaultParallelism, -(-2 * n_rows // RANGE_ROWS))
    if top is None:
        return stored.selectExpr("stream", "t", "q", "q AS n")

    def in_leaf(pdf):
        pdf = pdf.sort_values(["t", "y"], na_position="first")
        y, q = pdf["y"].to_numpy(np.float64), pdf["q"].to_numpy(np.float64)
        asked, known = ~np.isnan(q), ~np.isnan(y)
        # queries of a time stand before its data
        values = np.empty(2 * len(pdf), np.int64)
        values[0::2] = np.where(asked, 2 * np.nan_to_num(q) + 1, 0)
        values[1::2] = np.where(known, 2 * np.nan_to_num(y), 0)
        is_data = np.zeros(len(values), bool)
        is_data[1::2] = known
        counted = earlier_greater(np.maximum(values, 0), is_data)[0::2]
        out = pdf.loc[asked, ["stream", "t"]]
        return out.assign(q=q[asked].astype(np.int64), n=counted[asked])

    keyed = stored.withColumn("leaf", F.floor(F.col("t") / leaf))
    # rows may ask more than once at a time; equal questions are one
    found = keyed.groupBy("stream", "leaf").applyInPandas(in_leaf, "stream string, t long, q long, n long")
    shift = leaf_bits
    while top >> shift:
        found = found.unionAll(_level(stored, shift, digit_bits, ranges))
        shift += digit_bits
    return found.groupBy("stream", "t", "q").agg(F.sum("n").alias("n"))


def _level(stored: DataFrame, shift: int, digit_bits: int, ranges: int) -> DataFrame:
    """Pairs whose times agree above the digit at shift and differ in it."""
    digit = F.shiftright("t", shift).bitwiseAND(F.lit((1 << digit_bits) - 1)).cast("int")
    parent = F.shiftright("t", shift + digit_bits)
    data = stored.where("y IS NOT NULL").select("stream", "t", parent.alias("parent"), digit.alias("digit"), (2 * F.col("y")).alias("v"), F.lit(True).alias("is_data"))
    asked = stored.where("q IS NOT NULL").select("stream", "t", parent.alias("parent"), digit.alias("digit"), (2 * F.col("q") + 1).alias("v"), F.lit(False).alias("is_data"))
    dealt = data.unionAll(asked).repartitionByRange(ranges, "stream", "parent", "v").withColumn("part", F.spark_partition_id())
    placed = materialise(dealt, "dominance-level")
    sums = placed.where("is_data").groupBy("stream", "parent", "part", "digit").agg(F.count(F.lit(1)).alias("n"))

    def above(pdf):
        """For each range of a parent and digit: data of smaller digits in higher ranges."""
        import pandas as pd

        wide = pdf.pivot_table(index="part", columns="digit", values="n", aggfunc="sum", fill_value=0).sort_index(ascending=False)
        parts = range(int(pdf["low"].iloc[0]), int(pdf["high"].iloc[0]) + 1)
        wide = wide.reindex(index=sorted(parts, reverse=True), columns=range(1 << digit_bits), fill_value=0)
        before = (wide.cumsum() - wide).cumsum(axis=1).shift(1, axis=1, fill_value=0)
        keep = before.to_numpy().max(axis=1) > 0
        rows = before[keep]
        return pd.DataFrame({"part": rows.index.to_numpy("int32"), "stream": pdf["stream"].iloc[0], "parent": pdf["parent"].iloc[0], "before": pd.Series([r.tolist() for r in rows.to_numpy("int64")], dtype=object)})[["stream", "parent", "part", "before"]]

    span = placed.groupBy("stream", "parent").agg(F.min("part").alias("low"), F.max("part").alias("high"))
    offsets = sums.join(span, ["stream", "parent"]).groupBy("stream", "parent").applyInPandas(above, "stream string, parent long, part int, before array<long>")

    def in_range(key, rows, before):
        import pandas as pd

        out = []
        known = {(s, p): np.array(b) for s, p, b in zip(before["stream"], before["parent"], before["before"], strict=True)}
        for (s, p), pdf in rows.groupby(["stream", "parent"], sort=False):
            pdf = pdf.sort_values("v", ascending=False, kind="stable")
            digits, is_data = pdf["digit"].to_numpy(np.int64), pdf["is_data"].to_numpy(bool)
            n = earlier_greater((1 << digit_bits) - 1 - digits, is_data)
            if (s, p) in known:
                n = n + known[s, p][digits]
            asked = ~is_data
            out.append(pd.DataFrame({"stream": s, "t": pdf["t"].to_numpy()[asked], "q": (pdf["v"].to_numpy()[asked] - 1) // 2, "n": n[asked]}))
        return pd.concat(out) if out else pd.DataFrame({"stream": [], "t": [], "q": [], "n": []})

    return placed.groupBy("part").cogroup(offsets.groupBy("part")).applyInPandas(in_range, "stream string, t long, q long, n long")


def distance(req: DataFrame, method: str = "fanout") -> DataFrame:
    """(stream, t, block, r, d): distinct blocks since the previous request of the block, null if it has none.

    fanout scales in tasks of one size; block_merge cuts a stream into at most MERGE_BLOCKS
    blocks of time; tree works in one task for each stream; range_join and
    first_occurrence follow the definition and are for checks.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    back = previous(req) if method == "tree" else materialise(previous(req), "previous")
    if method == "tree":
        return back.groupBy("stream").applyInPandas(_tree, "stream string, t long, block long, r long, d long")
    if method in ("range_join", "first_occurrence"):
        reused, other = back.where("r IS NOT NULL").alias("a"), back.alias("b")
        inside = (F.col("a.stream") == F.col("b.stream")) & (F.col("b.t") >= F.col("a.r")) & (F.col("b.t") < F.col("a.t"))
        if method == "range_join":
            counts = reused.join(other, inside).groupBy("a.stream", "a.t").agg(F.count_distinct("b.block").alias("d"))
        else:
            first = F.col("b.r").isNull() | (F.col("b.r") < F.col("a.r"))
            counts = reused.join(other, inside & first).groupBy("a.stream", "a.t").agg(F.count(F.lit(1)).alias("d"))
        return back.join(counts, ["stream", "t"], "left").select("stream", "t", "block", "r", "d")
    if method == "block_merge":
        return merged_distance(back)
    counted = dominance(back.select("stream", "t", F.col("r").alias("y"), F.col("r").alias("q"))).drop("q")
    joined = back.join(counted, ["stream", "t"], "left")
    return joined.select("stream", "t", "block", "r", F.when(F.col("r").isNotNull(), F.col("t") - F.col("r") - F.col("n")).alias("d"))


def merged_distance(back: DataFrame, least: int = MERGE_LEAST) -> DataFrame:
    """Distances of requests with previous ones (stream, t, block, r), by blocks of time that meet in lists of first and last requests.

    A block resolves reuses inside it. Of a block's other requests, the first of their
    item in it, the distance is the items seen in the block before, and those whose last
    request before the block is not older than r, less those of them that the block has
    seen again. The last requests of r's own block are counted there; whole blocks in
    between are counted from a table of how many last requests of a block wait for which
    later block, at most MERGE_BLOCKS squared numbers for a stream.
    """
    import pandas as pd

    top = back.agg(F.max("t")).first()[0] or 1
    size = max(least, -(-top // MERGE_BLOCKS))
    blk = lambda c: F.floor((F.col(c) - 1) / size)
    cut = back.withColumns({"blk": blk("t"), "of": blk("r")})

    def inside(pdf):
        pdf = pdf.sort_values("t")
        r = pdf["r"].to_numpy(np.float64)
        known = ~np.isnan(r)
        t, start = pdf["t"].to_numpy(np.int64), int(pdf["blk"].iloc[0]) * size + 1
        values = np.where(known, r, 0).astype(np.int64)
        later = earlier_greater(values, known)
        local = known & (values >= start)
        before = np.cumsum(~local) - ~local  # items seen in the block
        # of the first requests so far, those with a later previous request; reuses inside have one always
        again = later - (np.cumsum(local) - local)
        d = np.where(local, t - values - later, before - again)
        out = pdf[["stream", "t", "block"]].assign(r=pdf["r"].astype("Int64"), d=pd.array(np.where(known, d, 0), "Int64"), of=pdf["of"].astype("Int64"), blk=pdf["blk"])
        out.loc[~known, "d"] = pd.NA
        out.loc[local, "of"] = pd.NA
        return out

    told = materialise(cut.groupBy("stream", "blk").applyInPandas(inside, "stream string, t long, block long, r long, d long, of long, blk long"), "block-distances")
    last = F.lit(MERGE_BLOCKS * 2).cast("long")
    waits = told.where("of IS NOT NULL").select("stream", F.col("of").alias("blk"), F.col("r").alias("time"), F.col("blk").alias("for"))
    done = back.groupBy("stream", "block").agg(F.max("t").alias("time")).select("stream", blk("time").alias("blk"), "time", last.alias("for"))
    lasts = waits.unionAll(done)

    def own(pdf):
        """Of each last request, those of its block that are not older and wait at least as long."""
        pdf = pdf.sort_values("time", ascending=False)
        n = len(pdf)
        order = pdf["for"].to_numpy(np.int64) * (n + 1) + np.arange(n, 0, -1)
        return pdf[["stream", "time"]].assign(own=1 + earlier_greater(order))

    counted = lasts.groupBy("stream", "blk").applyInPandas(own, "stream string, time long, own long")
    passed = _passed(lasts)
    crossing = told.where("of IS NOT NULL").join(counted.withColumnRenamed("time", "r"), ["stream", "r"]).join(passed, ["stream", "of", "blk"])
    met = crossing.select("stream", "t", "block", "r", (F.col("d") + F.col("own") + F.col("between")).alias("d"))
    return told.where("of IS NULL").select("stream", "t", "block", "r", "d").unionAll(met)


def _passed(lasts: DataFrame) -> DataFrame:
    """(stream, of, blk, between) from last requests of blocks of time (stream, blk, for): of each pair of blocks (of, blk), the last requests of the blocks between them that wait for blk or later."""

    def between(pdf):
        import pandas as pd

        n = int(max(pdf["blk"].max(), pdf.loc[pdf["for"] < MERGE_BLOCKS * 2, "for"].max(skipna=True) if (pdf["for"] < MERGE_BLOCKS * 2).any() else 0)) + 1
        table = np.zeros((n, n + 1), np.int64)
        np.add.at(table, (pdf["blk"].to_numpy(), np.minimum(pdf["for"].to_numpy(), n)), pdf["k"].to_numpy())
        waiting = table[:, ::-1].cumsum(axis=1)[:, ::-1]
        upto = np.concatenate([np.zeros((1, n + 1), np.int64), waiting.cumsum(axis=0)])
        of, to = np.nonzero(table[:, :n])
        return pd.DataFrame({"stream": pdf["stream"].iloc[0], "of": of, "blk": to, "between": upto[to, to] - upto[of + 1, to]})

    return lasts.groupBy("stream", "blk", "for").agg(F.count(F.lit(1)).alias("k")).groupBy("stream").applyInPandas(between, "stream string, of long, blk long, between long")


def time_blocks(req: DataFrame, size: int | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(within, items, sizes) for counted(): reuses inside blocks of time by distance (stream, ds, hs), chained items, and curves.request_count.

    As merged_distance(), but a block of time counts reuses inside it itself and hands on
    one row for each item: its first and last request there. Rows of an item are chained
    over blocks; a last request counts those of its block that outlast it and goes on to
    the block of the item's next request, where the distances are told and counted.
    """
    import pyarrow as pa

    if size is None:
        m = req.agg(F.max("t")).first()[0] or 1
        size = max(min(COUNT_MOST, max(MERGE_LEAST, -(-m // req.sparkSession.sparkContext.defaultParallelism))), -(-m // MERGE_BLOCKS))
    told = pa.schema([("stream", pa.string()), *[(c, pa.int64()) for c in ("blk", "block", "first", "last")], ("ds", pa.list_(pa.int64())), ("hs", pa.list_(pa.int64()))])

    def inside(key, rows):
        stream, blk = key[0].as_py(), key[1].as_py()
        t, blocks = rows["t"].to_numpy(), rows["block"].to_numpy()
        order = np.argsort(t, kind="stable")
        t, blocks = t[order], blocks[order]
        order = np.argsort(blocks, kind="stable")
        same = blocks[order[1:]] == blocks[order[:-1]]
        r = np.full(len(t), -1)
        r[order[1:][same]] = order[:-1][same]
        local = np.flatnonzero(r >= 0)
        r = r[local]
        d, h = np.unique(local - r - earlier_greater(r), return_counts=True)
        first, last = order[np.r_[True, ~same]], order[np.r_[~same, True]]
        items = _table(told, len(first), stream=stream, blk=blk, block=blocks[first], first=t[first], last=t[last])
        return pa.concat_tables([items, _table(told, 1, stream=stream, blk=blk, ds=[d], hs=[h])])

    cut = req.select("stream", F.floor((F.col("t") - 1) / size).alias("blk"), "t", "block")
    stored = materialise(cut.groupBy("stream", "blk").applyInArrow(inside, "stream string, blk long, block long, first long, last long, ds array<long>, hs array<long>"), "time-blocks")
    chain = Window.partitionBy("stream", "block").orderBy("blk")
    items = stored.where("ds IS NULL").select(
        "stream", "blk", "first", "last", F.coalesce(F.lead("blk").over(chain), F.lit(MERGE_BLOCKS * 2).cast("long")).alias("for"), F.lead("first").over(chain).alias("next"), F.lag("blk").over(chain).isNull().alias("new"))
    items = materialise(items, "chained-items")
    within = stored.where("ds IS NOT NULL").select("stream", "ds", "hs")
    inside_m = F.aggregate("hs", F.lit(0).cast("long"), lambda a, h: a + h)
    rows = items.select("stream", F.lit(1).cast("long").alias("m"), F.col("new").cast("long").alias("n")).unionAll(within.select("stream", inside_m, F.lit(0).cast("long")))
    return within, items, materialise(rows.groupBy("stream").agg(F.sum("m").alias("m"), F.sum("n").alias("n")), "sizes")


def _table(schema, n: int, **columns):
    """An Arrow table of n rows; scalars are repeated, columns not given are null."""
    import pyarrow as pa

    return pa.table([pa.array(np.full(n, columns[f.name]) if np.isscalar(columns[f.name]) else columns[f.name], f.type) if f.name in columns else pa.nulls(n, f.type) for f in schema], schema=schema)


def counted(within: DataFrame, items: DataFrame, w: int) -> DataFrame:
    """(stream, bucket, h) as curves.histogram of the distances, in buckets of w, from time_blocks()."""
    import pyarrow as pa

    never = MERGE_BLOCKS * 2
    asking = pa.schema([("stream", pa.string()), *[(c, pa.int64()) for c in ("to", "of", "r", "t", "own")]])
    hist = pa.schema([("stream", pa.string()), ("bucket", pa.int64()), ("h", pa.int64())])

    def own(key, rows):
        stream, blk = key[0].as_py(), key[1].as_py()
        order = np.argsort(rows["last"].to_numpy())[::-1]
        rows = rows.take(order)
        n, until = len(rows), rows["for"].to_numpy()
        outlasted = 1 + earlier_greater(until * (n + 1) + np.arange(n, 0, -1))
        on, new = until < never, rows["new"].to_numpy()
        asked = _table(asking, int(on.sum()), stream=stream, to=until[on], of=blk, r=rows["last"].to_numpy()[on], t=rows["next"].to_numpy(zero_copy_only=False)[on].astype(np.int64), own=outlasted[on])
        return pa.concat_tables([asked, _table(asking, int(new.sum()), stream=stream, to=blk, of=-1, r=0, t=rows["first"].to_numpy()[new], own=0)])

    asked = items.groupBy("stream", "blk").applyInArrow(own, "stream string, to long, of long, r long, t long, own long")
    passed = _passed(items).withColumnRenamed("blk", "to")

    def meet(key, rows, passed):
        order = np.argsort(rows["t"].to_numpy())
        of, r, own = (rows[c].to_numpy()[order] for c in ("of", "r", "own"))
        known = of >= 0
        between = np.zeros(int(of.max(initial=0)) + 1, np.int64)
        if len(passed):
            between[passed["of"].to_numpy()] = passed["between"].to_numpy()
        d = own + between[of] + np.arange(len(of)) - earlier_greater(r, known)
        bucket, h = np.unique(-(-d[known] // w), return_counts=True)
        return _table(hist, len(h), stream=key[0].as_py(), bucket=bucket, h=h)

    met = asked.groupBy("stream", "to").cogroup(passed.groupBy("stream", "to")).applyInArrow(meet, "stream string, bucket long, h long")
    each = within.select("stream", F.explode(F.arrays_zip("ds", "hs")).alias("x")).select("stream", F.ceil(F.col("x.ds") / w).alias("bucket"), F.col("x.hs").alias("h"))
    return each.unionAll(met).groupBy("stream", F.col("bucket").cast("int").alias("bucket")).agg(F.sum("h").alias("h"))


def _tree(pdf):
    """Stack distances of one stream with a binary indexed tree over times."""
    import pandas as pd

    pdf = pdf.sort_values("t")
    t = pdf["t"].to_numpy()
    r = pdf["r"].fillna(0).to_numpy(np.int64)
    size = int(t.max()) + 1
    tree = [0] * (size + 1)

    def add(i: int, by: int) -> None:
        while i <= size:
            tree[i] += by
            i += i & -i

    def upto(i: int) -> int:
        total = 0
        while i > 0:
            total += tree[i]
            i -= i & -i
        return total

    found: list = []
    live = 0
    for now, back in zip(t.tolist(), r.tolist(), strict=True):
        if back:
            found.append(live - upto(back - 1))
            add(back, -1)
            live -= 1
        else:
            found.append(None)
        add(now, 1)
        live += 1
    return pdf.assign(d=pd.array(found, "Int64"))[["stream", "t", "block", "r", "d"]]


def range_pairs(req: DataFrame, width: int = 256) -> DataFrame:
    """Pairs (t, s) with r <= s < t, by an equi-join on buckets of time; as many rows as reuse times sum to."""
    back = previous(req).where("r IS NOT NULL")
    spread = back.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("r") / width), F.floor((F.col("t") - 1) / width))))
    data = req.select("stream", F.col("t").alias("s"), F.col("block").alias("b"), F.floor(F.col("t") / width).alias("bucket"))
    return spread.join(data, ["stream", "bucket"]).where("s >= r AND s < t").select("stream", "t", "r", "s", "b")


def distinct_between(req: DataFrame, pairs: DataFrame) -> DataFrame:
    """(stream, lo, hi, x): distinct blocks requested at lo <= time < hi, for pairs (stream, lo, hi).

    x = (hi - lo) less the requests of [lo, hi) whose previous one is in it too; both
    kinds of rows go through the dominance count, the pairs as queries at their hi.
    """
    asked = pairs.select("stream", "lo", "hi").distinct()
    none = F.lit(None).cast("long")
    data = previous(req).select("stream", "t", F.col("r").alias("y"), none.alias("q"))
    points = data.unionAll(asked.select("stream", F.col("hi").alias("t"), none.alias("y"), (F.col("lo") - 1).alias("q")))
    counted = dominance(points).select("stream", (F.col("q") + 1).alias("lo"), F.col("t").alias("hi"), "n")
    return asked.join(counted, ["stream", "lo", "hi"]).select("stream", "lo", "hi", (F.col("hi") - F.col("lo") - F.col("n")).alias("x"))
