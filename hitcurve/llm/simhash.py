"""SimHash near-duplicates found through anchor points of a covering code.

Each 64-bit fingerprint is cut into two halves of 32 bits. Two fingerprints that
differ in at most two bits differ in at most one bit of some half. A half is
covered by the perfect one-error code on its low 31 bits, its top bit standing
as it is: every half lies within one bit (the covering radius) of an anchor. A
fingerprint has its home at the nearest anchor and is replicated to every anchor
within covering radius plus threshold, two bits; a pair thus meets where one of
them is at home. Pairs that meet are compared on all 64 bits.

Copies collapse before the search: only distinct fingerprints are replicated. Null
and wordless texts have fingerprint zero and link like any other. Repeated rows
give repeated results, an empty table gives none, extra columns are ignored, and a
null doc_id never becomes a component's name unless nothing else is in it.

Two bits of 64 are too few for copies that were edited: sets of shingles with a Jaccard
similarity of 0.8 differ in about 15 of 100 bits. `one_of_each` therefore takes wide
fingerprints of PARTS parts of 31 bits over the set of five-word shingles; copies with few
edits share the nearest anchor, the home, of some part. Anchors are kept by classes of size,
cut at other places for every other part, as sets that similar differ in size by at most a
quarter. A text meets the least text of each of its anchors, so a group of any size costs
at most a pair for each text and anchor. What homes miss is found exactly: of two sets that
similar, the rarest fifth of each and one more share a member, by any order that is the same
for all texts (here by counters of a fixed size). Texts meet the least text of each such
shingle first; then every pair that shares one and is not in one component yet.
The docstring of `one_of_each` states what is found.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.llm.common import documents, free_name, mix, row_pass, window_hashes
from hitcurve.llm.components import component_labels
from hitcurve.llm.substring_dedup import WordHashes, word_hashes
from hitcurve.storage import materialise

SEED = 42
SIZE, SIMILARITY, PARTS = 5, 0.8, 12
FILTER_BITS = 26
ORDER_BITS = 22  # counters that shingles share; they set the order of prefixes, not what is found
TOGGLES = 1024  # bits of the parities of a set
KEPT_WORDS = 1 << 16  # words whose hashes a worker keeps; others are hashed anew


def fingerprint(data: bytes | None, size: int = 3) -> int:
    """Majority bits of the XXH64 of word shingles; words are split at ASCII white space, A-Z lower-cased."""
    words = (data or b"").lower().split()
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) < size:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[j:] for j in range(size)), strict=False))
    h = np.array([digest(s, SEED) for s in shingles], np.uint64)
    set_bits = np.zeros(64, np.int64)
    for at in range(0, len(h), 8192):
        part = h[at : at + 8192]
        set_bits += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * set_bits > len(h), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, size: int = 3) -> DataFrame:
    """doc_id and the fingerprint as a signed long, a row for each row of docs."""

    def rows(given: dict) -> dict:
        found = np.array([fingerprint(x, size) for x in given["text"]], np.uint64)
        return {"doc_id": given["doc_id"], "fp": found.view(np.int64)}

    return row_pass(docs, ["doc_id", "text"], "doc_id long, fp long", rows, binary=("text",))


def _syndrome(low: str) -> str:
    """SQL for the syndrome of 31 bits: 0, or the place (1 to 31) of the bit that leads to the nearest anchor."""
    masks = [sum(1 << (place - 1) for place in range(1, 32) if place >> j & 1) for j in range(5)]
    return " + ".join(f"((bit_count({low} & {m}L) & 1) << {j})" for j, m in enumerate(masks))


def _flip(place: str) -> str:
    return f"(CASE WHEN {place} = 0 THEN 0L ELSE shiftleft(1L, {place} - 1) END)"


def anchors(distinct: DataFrame) -> DataFrame:
    """(fp, half, low, top, s) of both halves: the coded 31 bits, the plain bit and the syndrome."""
    halves = distinct.selectExpr("fp", "inline(array(named_struct('half', 0, 'bits', fp & 4294967295L), named_struct('half', 1, 'bits', shiftrightunsigned(fp, 32))))")
    split = halves.selectExpr("fp", "half", "bits & 2147483647L AS low", "shiftrightunsigned(bits, 31) AS top")
    return split.withColumn("s", F.expr(_syndrome("low")).cast("int"))


def _code(top: str, low: str) -> str:
    return f"(half << 32 | ({top}) << 31 | ({low}))".replace("half", "cast(half AS bigint)")


def homes(placed: DataFrame) -> DataFrame:
    return placed.selectExpr("fp", f"{_code('top', 'low ^ ' + _flip('s'))} AS anchor")


def visits(placed: DataFrame) -> DataFrame:
    """Every anchor within two bits of a half."""
    near = f"transform(filter(sequence(0, 31), a -> s = 0 AND a = 0 OR a < (a ^ s)), a -> {_code('top', f'low ^ {_flip("a")} ^ {_flip("(a ^ s)")}')})"
    across = f"array({_code('1L - top', 'low ^ ' + _flip('s'))})"
    return placed.selectExpr("fp", f"explode(concat({near}, {across})) AS anchor")


def links(distinct: DataFrame, threshold: int = 2) -> DataFrame:
    """Pairs of distinct fingerprints within the threshold, each at least once."""
    if not 0 <= threshold <= 2:
        raise ValueError("two halves of radius one cover thresholds up to 2")
    placed = anchors(distinct)
    at_home, visiting = homes(placed).alias("h"), visits(placed).withColumnRenamed("fp", "other").alias("v")
    close: Column = (F.col("h.anchor") == F.col("v.anchor")) & (F.col("h.fp") != F.col("v.other")) & (F.bit_count(F.col("h.fp").bitwiseXOR(F.col("v.other"))) <= threshold)
    return at_home.join(visiting, close).selectExpr("least(fp, other) AS u", "greatest(fp, other) AS v").distinct()


def components_of(fps: DataFrame, threshold: int = 2) -> DataFrame:
    """(fp, root): the component of each fingerprint of a table with columns fp and doc_id."""
    distinct = fps.select("fp").distinct()
    roots = component_labels(links(distinct, threshold))
    return materialise(distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", F.coalesce("root", "fp").alias("root")), "fingerprint-roots")


def near_duplicates(docs: DataFrame, size: int = 3, threshold: int = 2) -> DataFrame:
    """doc_id, fp and component_id (smallest doc_id reachable over links) of every row."""
    stored = materialise(fingerprints(docs, size), "fingerprints")
    roots = components_of(stored, threshold)
    least = stored.groupBy("fp").agg(F.min("doc_id").alias("least")).join(roots, "fp").groupBy("root").agg(F.min("least").alias("component_id"))
    return stored.join(roots.join(least, "root").select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


def shingles(data: bytes | None, known: WordHashes, size: int = SIZE) -> np.ndarray:
    """The set of hashes of a text's shingles, sorted."""
    h = word_hashes((data or b"").lower().split(), known)
    return np.unique(window_hashes(h, min(size, len(h)), 0x9E3779B97F4A7C15)) if len(h) else h


def wide_fingerprint(found: np.ndarray, parts: int = PARTS) -> list[int]:
    """Majority bits of a set of hashes, two parts of 31 in each number."""
    out = []
    for j in range(0, parts, 2):
        h = mix(found * np.uint64(2 * j + 3) + np.uint64(0x9E3779B97F4A7C15))
        bits = np.zeros(64, np.int64)
        for at in range(0, len(h), 8192):
            part = h[at : at + 8192]
            bits += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        word = int(np.packbits(2 * bits > len(h), bitorder="little").view(np.uint64)[0])
        out.append(word & 0x3FFFFFFFFFFFFFFF)
    return out


def placed_parts(texts: DataFrame) -> DataFrame:
    """(th, place, low, s) of each part of texts (th, n, wide): the part's number with the class of size, its bits and its syndrome."""
    pairs = texts.select("th", (F.log(F.col("n").cast("double")) / (2 * math.log(1 / SIMILARITY))).alias("size"), F.posexplode("wide").alias("pair", "word"))
    each = pairs.selectExpr("th", "pair", "size", "inline(array(named_struct('half', 0, 'low', word & 2147483647L), named_struct('half', 1, 'low', shiftright(word, 31))))")
    return each.selectExpr("th", "low", "shiftleft(cast(floor(size + half / 2) AS bigint), 5) | (2 * pair + half) AS place").withColumn("s", F.expr(_syndrome("low")).cast("int"))


def at_home(texts: DataFrame) -> DataFrame:
    """(key, th) of the nearest anchor of each part."""
    return placed_parts(texts).selectExpr(f"shiftleft(place, 31) | (low ^ {_flip('s')}) AS key", "th")


def among(rows: DataFrame, keys: DataFrame) -> DataFrame:
    """The rows whose key may be one of keys (key), by a broadcast bitmap of FILTER_BITS bits, so that others need no shuffle."""
    place = lambda: F.pmod(F.xxhash64("key"), F.lit(1 << FILTER_BITS))
    words = keys.select(place().alias("place")).groupBy(F.shiftright("place", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(place & 63 AS int))")).alias("set"))
    entries = words.groupBy(F.shiftright("word", 9).alias("bucket")).agg(F.map_from_entries(F.collect_list(F.struct(F.col("word").bitwiseAND(F.lit(511)).cast("int").alias("i"), "set"))).alias("sets"))
    bitmap = entries.select("bucket", F.transform(F.sequence(F.lit(0), F.lit(511)), lambda i: F.coalesce(F.try_element_at("sets", i), F.lit(0).cast("long"))).alias("bits"))
    looked = rows.withColumn("place", place()).withColumn("bucket", F.shiftright("place", 15)).join(F.broadcast(bitmap), "bucket")
    return looked.where("getbit(bits[cast(shiftright(place, 6) & 511 AS int)], cast(place & 63 AS int)) = 1").select(*rows.columns)


def parities(found: np.ndarray) -> list[int]:
    """TOGGLES bits, each the parity of how many hashes of a set fall on it: two sets differ in at least as many members as their parities in bits."""
    odd = np.bincount((found >> np.uint64(54)).astype(np.int64), minlength=TOGGLES) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.int64).tolist()


def shingle_counts(texts: DataFrame) -> np.ndarray:
    """How often shingles of each counter occur in all texts (text), up to 65535."""
    few = texts.coalesce(max(1, texts.sparkSession.sparkContext.defaultParallelism, texts.rdd.getNumPartitions() // 64))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, known = np.zeros(1 << ORDER_BITS, np.uint32), WordHashes(KEPT_WORDS)
        for batch in batches:
            for text in batch.column(0).cast(pa.binary()):
                np.add.at(total, counter_of(shingles(text.as_py(), known)), 1)
        for at in range(0, len(total), 1 << 16):
            yield pa.RecordBatch.from_pydict({"at": pa.array([at], pa.int32()), "n": pa.array([np.minimum(total[at : at + (1 << 16)], 65535).astype(np.uint16).tobytes()], pa.binary())})

    def add(pdf):
        import pandas as pd

        n = np.sum([np.frombuffer(x, np.uint16).astype(np.int64) for x in pdf["n"]], axis=0)
        return pd.DataFrame({"at": pdf["at"].iloc[:1], "n": [np.minimum(n, 65535).astype(np.uint16).tobytes()]})

    out = np.zeros(1 << ORDER_BITS, np.uint16)
    for at, n in few.select("text").mapInArrow(count, "at int, n binary").groupBy("at").applyInPandas(add, "at int, n binary").toLocalIterator():
        out[at : at + (1 << 16)] = np.frombuffer(n, np.uint16)
    return out


def counter_of(found: np.ndarray) -> np.ndarray:
    return (found & np.uint64((1 << ORDER_BITS) - 1)).astype(np.int64)


def prefix(found: np.ndarray, counts: np.ndarray, similarity: float) -> np.ndarray:
    """The rarest shingles of a set, as many as leave too few others for that similarity: similar sets share one of theirs."""
    least = math.ceil(similarity * len(found) - 1e-9)
    return found[np.lexsort((found, counts[counter_of(found)]))[: len(found) - least + 1]]


def prefixes(texts: DataFrame, similarity: float) -> DataFrame:
    """(key, th, n, at): the prefix of each text (th, text) with its set's size and the places in its order."""
    known, shared = WordHashes(KEPT_WORDS), texts.sparkSession.sparkContext.broadcast(shingle_counts(texts))

    def rows(given: dict) -> dict:
        out: dict = {"key": [], "th": [], "n": [], "at": []}
        for th, text in zip(given["th"], given["text"], strict=True):
            found = shingles(text, known)
            if len(found):
                first = prefix(found, shared.value, similarity)
                out["key"].append(first.view(np.int64))
                out["th"].append(np.full(len(first), th, np.int64))
                out["n"].append(np.full(len(first), len(found), np.int32))
                out["at"].append(np.arange(len(first), dtype=np.int32))
        return {k: np.concatenate(v) if v else np.empty(0, np.int64) for k, v in out.items()}

    return row_pass(texts, ["th", "text"], "key long, th long, n int, at int", rows, binary=("text",))


def alike(candidates: DataFrame, stored: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """Of pairs (u, v), those as similar as that: by sizes and parities, which tell no similar pair apart, then exactly."""
    side = lambda name: stored.select(F.col("th").alias(name), F.col("n").alias(f"n_{name}"), F.col("odd").alias(f"odd_{name}"))
    near = candidates.join(side("u"), "u").join(side("v"), "v").where((F.col("n_u") >= similarity * F.col("n_v") - 1e-9) & (F.col("n_v") >= similarity * F.col("n_u") - 1e-9))
    apart = F.aggregate(F.zip_with("odd_u", "odd_v", lambda a, b: F.bit_count(a.bitwiseXOR(b))), F.lit(0), lambda x, y: x + y)
    most = (1 - similarity) / (1 + similarity) * (F.col("n_u") + F.col("n_v")) + 1e-9
    close = materialise(near.where(apart <= most).select("u", "v"), "close-pairs")
    known = WordHashes(KEPT_WORDS)
    # a table of known size, so that texts need no shuffle while it is small
    wanted = materialise(close.select(F.col("u").alias("th")).distinct().union(close.select(F.col("v").alias("th")).distinct()).distinct(), "wanted-texts")
    rows = lambda given: {"th": given["th"], "found": [shingles(x, known).view(np.int64) for x in given["text"]]}
    sets = materialise(row_pass(texts.join(wanted, "th").dropDuplicates(["th"]), ["th", "text"], "th long, found array<long>", rows, binary=("text",)), "shingle-sets")
    of = lambda name: sets.select(F.col("th").alias(name), F.col("found").alias(f"set_{name}"))
    common = F.size(F.array_intersect("set_u", "set_v"))
    return close.join(of("u"), "u").join(of("v"), "v").where(common >= similarity * (F.size("set_u") + F.size("set_v") - common) - 1e-9).select("u", "v")


def with_least(rows: DataFrame) -> DataFrame:
    """Pairs (u, v) of each text of rows (key, th) and the least text of a key of its."""
    hubs = materialise(rows.groupBy("key").agg(F.min("th").alias("u"), F.max("th").alias("last")).where("u < last").select("key", "u"), "anchor-hubs")
    return among(rows, hubs).join(hubs, "key").where("th != u").select("u", F.col("th").alias("v")).distinct()


def across(rows: DataFrame, roots: DataFrame, similarity: float) -> DataFrame:
    """Pairs (u, v) of all texts of rows (key, th, n, at) that share a key, have different roots (node, root) and by sizes and places may be similar."""
    rooted = rows.join(roots, F.col("th") == F.col("node"), "left").select("key", "th", "n", "at", F.coalesce("root", "th").alias("root"))
    mixed = rooted.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high").select("key")
    kept = materialise(rooted.join(mixed, "key"), "mixed-keys")
    a, b = kept.alias("a"), kept.alias("b")
    size = (F.col("a.n") >= similarity * F.col("b.n") - 1e-9) & (F.col("b.n") >= similarity * F.col("a.n") - 1e-9)
    # members from the first common one on
    left = F.least(F.col("a.n") - F.col("a.at"), F.col("b.n") - F.col("b.at"))
    enough = left >= similarity / (1 + similarity) * (F.col("a.n") + F.col("b.n")) - 1e-9
    return a.join(b, (F.col("a.key") == F.col("b.key")) & (F.col("a.root") < F.col("b.root")) & size & enough).select(F.col("a.th").alias("u"), F.col("b.th").alias("v")).distinct()


def similar_links(stored: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """Pairs (u, v), as similar as that, of texts (th, n, wide, odd) whose components are those of all such pairs.

    Texts that share a home anchor meet the least text there, then those that share a shingle of
    their prefixes the least text of it; of texts that share such a shingle and are in different
    components still, every pair is compared.
    """
    first = materialise(alike(with_least(at_home(stored)), stored, texts, similarity), "home-links")
    rows = materialise(prefixes(texts, similarity), "prefixes")
    shared = rows.groupBy("key").agg(F.min("th").alias("low"), F.max("th").alias("high")).where("low < high").select("key")
    shared = materialise(shared, "shared-keys")
    met = materialise(among(rows, shared).join(shared, "key").distinct(), "shared-prefixes")
    second = materialise(first.unionAll(alike(with_least(met.select("key", "th")), stored, texts, similarity)), "least-links")
    roots = materialise(component_labels(second), "least-roots")
    return second.unionAll(alike(across(met, roots, similarity), stored, texts, similarity))


def one_of_each(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of docs, all columns, with the smallest doc_id of their near-duplicates; of repeated rows one.

    Near-duplicates are equal texts and components of texts whose sets of five-word
    shingles (A-Z lower-cased; a text below five words is one) have that Jaccard
    similarity or more. All of them are found and nothing else is linked.
    Null and wordless texts are no copies of anything and stay; a null doc_id counts as
    the largest; empty tables give no rows; extra columns, of any names, are kept.
    """
    doc, th, row = (free_name(docs, x) for x in ("doc_key", "text_key", "row_in_key"))
    keys = docs.withColumns({doc: F.coalesce(F.col("doc_id").cast("long"), F.lit((1 << 63) - 1)), th: F.xxhash64("text")})
    known = WordHashes(KEPT_WORDS)

    def signed(given: dict) -> dict:
        found = [shingles(x, known) for x in given["text"]]
        return {"doc": given["doc"], "th": given["th"], "n": [len(x) for x in found], "wide": [wide_fingerprint(x) if len(x) else None for x in found], "odd": [parities(x) if len(x) else None for x in found]}

    plain = keys.select(F.col(doc).alias("doc"), F.col(th).alias("th"), "text")
    stored = materialise(row_pass(plain, ["doc", "th", "text"], "doc long, th long, n int, wide array<long>, odd array<long>", signed, binary=("text",)), "wide-fingerprints")
    distinct = materialise(stored.where("n > 0").groupBy("th").agg(F.min("doc").alias("doc"), F.first("n").alias("n"), F.first("wide").alias("wide"), F.first("odd").alias("odd")), "distinct-texts")
    pairs = materialise(similar_links(distinct.select("th", "n", "wide", "odd"), plain.select("th", "text"), similarity), "similar-pairs")
    roots = component_labels(pairs)
    least = distinct.join(roots, F.col("th") == F.col("node"), "left").groupBy(F.coalesce("root", "th").alias("root")).agg(F.min(F.struct("doc", "th")).alias("first")).select("first.*")
    # what goes is less than what stays: a mark for each, and for what stays but has repeated rows
    told = stored.groupBy("doc", "th").agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("times")).join(least.withColumn("first", F.lit(True)), ["doc", "th"], "left")
    stays = (F.col("n") == 0) | F.col("first").isNotNull()
    marks = materialise(told.where(~stays | (F.col("times") > 1)).select(F.col("doc").alias(doc), F.col("th").alias(th), stays.alias(row)), "copy-marks")
    plainly = keys.join(marks, [doc, th], "left_anti")
    repeated = keys.join(marks.where(F.col(row)), [doc, th]).withColumn(row, F.row_number().over(Window.partitionBy(doc, th).orderBy(F.lit(0)))).where(F.col(row) == 1)
    columns = [F.col(f"`{c}`") for c in docs.columns]
    return plainly.select(*columns).unionAll(repeated.select(*columns))


def query(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(documents(spark, sf_dir))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
