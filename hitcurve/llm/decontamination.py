"""Benchmark decontamination by template canonicalisation.

Words lose the punctuation around them and their case. Numbers, quantities and units become
typed placeholders, so that a question asked with other values gives the same template; a
second template of windows that hold names (capitalised words inside a sentence) has
placeholders for these too, while the first keeps them as words, whatever their case.
Template windows of `window` words are hashed. The benchmark's windows are a table; the
documents' windows pass a bitmap of fixed size of the benchmark's hashes, and what passes
joins that table by hash, by a broadcast only where Spark finds the table small.

Matches of a document and an item are put together where they lie on one diagonal, near
each other and in the item's order: diagonals are cut into overlapping bands as wide as the
item. In a band every slot value of the item is bound to the value that stands for it most
often, and every name of the document to the slot value that it stands for; only windows
that agree with their bindings count. A document holds an item if those windows cover
`coverage` of the item's words.

Windows with fewer than MIN_LITERALS plain words count only where all their slot values
are the item's own, unless the item has no other; with names as placeholders they don't
count. Items below `window` words are one window as long as they are. Null and
wordless texts match nothing; null item ids stay null; repeated rows give repeated
results, of documents and of items; empty tables give none; extra columns are ignored;
texts are read whole, however long.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import documents, free_name, row_pass, window_hashes, with_row_id
from hitcurve.storage import materialise

WINDOW = 5
COVERAGE = 0.8
MIN_LITERALS = 3
LEAST_BAND = 8
FILTER_BITS = 24
BUCKET = 32768  # bits of one bitmap of Spark's
MULTIPLIER = 0x9E3779B97F4A7C15
NUMBER, QUANTITY, UNIT, NAME = (0x1111111111111110, 0x2222222222222220, 0x3333333333333330, 0x4444444444444440)
CAPITAL, ENDS, DROPPED, SLOT = 1, 2, 4, 8
FLAGS = 15

# fixed values
UNITS = frozenset("mm cm m km in ft yd mi mg g kg t lb oz ml l gal s sec second seconds min minute minutes h hr hour hours day days week weeks month months year years meter meters metre metres kilometer kilometers kilometre kilometres mile miles foot feet inch inches gram grams kilogram kilograms pound pounds liter liters litre litres dollar dollars euro euros cent cents percent degree degrees mph kmh".split())
NUMBER_WORDS = frozenset("zero one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty thirty forty fifty sixty seventy eighty ninety hundred thousand million billion".split())
DIGITS = re.compile(r"[+-]?\d+(?:[.,:/-]\d+)*")
MEASURED = re.compile(r"[+-]?\d+(?:[.,]\d+)*[^\W\d_]{1,4}")
EDGES = re.compile(r"^[\W_]+|[\W_]+$")


class Canon(dict):
    """Packed canonical form of each raw word: a hash, and the flags in its low bits."""

    def __missing__(self, word: str) -> int:
        if word.isalpha():
            body, flags = word, 0
        else:
            body = EDGES.sub("", word)
            flags = ENDS if word.rstrip("\"')]}»”’*#&$%")[-1:] in tuple(".!?:…") else 0
        low = body.lower()
        if not body:
            value = DROPPED
        elif low in NUMBER_WORDS or not body.isalpha() and DIGITS.fullmatch(body):
            value = NUMBER | SLOT
        elif not body.isalpha() and MEASURED.fullmatch(body):
            value = QUANTITY | SLOT
        elif low in UNITS:
            value = UNIT | SLOT
        else:
            value = xxhash.xxh64_intdigest(low) & ~FLAGS | (CAPITAL if body[0].isupper() and not body.isupper() else 0)
        if len(word) < 64 and len(self) < 1 << 18:
            self[word] = value | flags
        return value | flags


def canonical(text: str | None, canon: Canon) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """(raw words, template hashes, slots, names) without words that are punctuation only; names are words in the template."""
    words = (text or "").split()
    packed = np.array([canon[w] for w in words], np.uint64)
    ends = (packed & np.uint64(ENDS)) != 0
    kept = (packed & np.uint64(DROPPED)) == 0
    starts = np.ones(len(packed), bool)
    starts[1:] = ends[:-1]
    named = ((packed & np.uint64(CAPITAL)) != 0) & ~starts
    slots = (packed & np.uint64(SLOT)) != 0
    template = packed & np.uint64(~FLAGS & (1 << 64) - 1)
    if kept.all():
        return words, template, slots, named
    at = np.flatnonzero(kept)
    return [words[i] for i in at], template[at], slots[at], named[at]


def windows(template: np.ndarray, slots: np.ndarray, named: np.ndarray, size: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, bool]]:
    """(hashes, places, slots, whether names are slots) of a text's windows: all with names as words, and those with names as placeholders."""
    hashes = window_hashes(template, size, MULTIPLIER)
    yield hashes, np.arange(len(hashes)), slots, False
    if len(hashes) and named.any():
        holds = np.convolve(named, np.ones(size, np.int64), "valid") > 0
        places = np.flatnonzero(holds)
        if len(places):
            yield window_hashes(np.where(named, np.uint64(NAME), template), size, MULTIPLIER)[places], places, slots | named, True


def _value(word: str) -> str:
    return EDGES.sub("", word).lower()


def item_windows(text: str | None, window: int, canon: Canon) -> list[tuple[int, int, int, int, list, bool]]:
    """(hash, size, place, words of the item, slot values, whether the values must be the item's own) of an item."""
    words, template, slots, named = canonical(text, canon)
    size, out = min(window, len(words)), []
    if not size:
        return out
    for hashes, places, own, with_names in windows(template, slots, named, size):
        literals = [size - int(own[i : i + size].sum()) for i in places]
        least = MIN_LITERALS if with_names else min(MIN_LITERALS, max(literals))
        for h, place, n in zip(hashes.view(np.int64).tolist(), places.tolist(), literals, strict=True):
            if n >= least or not with_names:
                out.append((h, size, place, len(words), [_value(words[place + j]) for j in range(size) if own[place + j]], n < least))
    return out


def benchmark_table(benchmark: DataFrame, window: int) -> DataFrame:
    """(item_row, item_id, h, size, place, n_words, item_values, own_only): the benchmark's windows."""

    def rows(given: dict) -> dict:
        canon = Canon()
        found = [(row, item, *w) for row, item, text in zip(given["row_id"], given["item_id"], given["text"], strict=True) for w in item_windows(text, window, canon)]
        names = ("item_row", "item_id", "h", "size", "place", "n_words", "item_values", "own_only")
        return dict(zip(names, zip(*found, strict=True), strict=True)) if found else {n: [] for n in names}

    items = with_row_id(benchmark, "item_id", "text").select("row_id", F.col("item_id").cast("long").alias("item_id"), "text")
    return row_pass(items, ["row_id", "item_id", "text"], "item_row long, item_id long, h long, size int, place int, n_words int, item_values array<string>, own_only boolean", rows)


def hash_filter(table: DataFrame) -> np.ndarray:
    """One bit for each of the high FILTER_BITS bits of a hash, packed; its size is fixed."""
    place = F.shiftrightunsigned("h", 64 - FILTER_BITS) + 1
    parts = table.select(F.bitmap_bucket_number(place).alias("bucket"), F.bitmap_bit_position(place).alias("bit")).groupBy("bucket").agg(F.bitmap_construct_agg("bit").alias("bits"))
    packed = np.zeros((1 << FILTER_BITS) // 8, np.uint8)
    for bucket, bits in parts.toLocalIterator():
        at = (bucket - 1) * BUCKET // 8
        packed[at : at + BUCKET // 8] = np.frombuffer(bits, np.uint8)
    return packed


def document_windows(docs: DataFrame, table: DataFrame) -> DataFrame:
    """(row_id, doc_id, h, size, at, doc_values): the documents' windows whose hashes the filter knows."""
    sizes = sorted(r[0] for r in table.select("size").distinct().collect())  # at most `window` of them
    shared = docs.sparkSession.sparkContext.broadcast(hash_filter(table))
    names = ("row_id", "doc_id", "h", "size", "at", "doc_values")
    held: dict = {}

    def rows(given: dict) -> dict:
        if not held:
            held["canon"], held["known"] = Canon(), np.unpackbits(shared.value, bitorder="little").view(bool)
        known, shift, found = held["known"], np.uint64(64 - FILTER_BITS), []
        for row_id, doc_id, text in zip(given["row_id"], given["doc_id"], given["text"], strict=True):
            words, template, slots, named = canonical(text, held["canon"])
            for size in sizes:
                for hashes, places, own, _ in windows(template, slots, named, size):
                    for i in np.flatnonzero(known[(hashes >> shift).astype(np.int64)]).tolist():
                        at = int(places[i])
                        found.append((row_id, doc_id, int(hashes[i : i + 1].view(np.int64)[0]), size, at, [_value(words[at + j]) for j in range(size) if own[at + j]]))
        return dict(zip(names, zip(*found, strict=True), strict=True)) if found else {n: [] for n in names}

    chosen = docs.select("row_id", F.col("doc_id").cast("long").alias("doc_id"), "text")
    return row_pass(chosen, ["row_id", "doc_id", "text"], "row_id long, doc_id long, h long, size int, at int, doc_values array<string>", rows)


def is_name(value: str) -> bool:
    return not (value in NUMBER_WORDS or value in UNITS or DIGITS.fullmatch(value) or MEASURED.fullmatch(value))


def agreement(matches: list[tuple]) -> tuple[int, int, int]:
    """(windows, consistent windows, words covered) of matches (place, size, at, item values, document values) of one band."""
    forth: dict[str, Counter] = defaultdict(Counter)
    back: dict[str, Counter] = defaultdict(Counter)
    for _, _, _, ours, theirs in matches:
        for v, x in zip(ours, theirs, strict=True):
            forth[v][x] += 1
            back[x][v] += 1
    best = lambda counted: min(counted, key=lambda k: (-counted[k], k))
    stands = {v: best(c) for v, c in forth.items()}
    names = {x: best(c) for x, c in back.items() if is_name(x)}
    agreed = [m for m in matches if all(stands[v] == x and names.get(x, v) == v for v, x in zip(m[3], m[4], strict=True))]
    covered = {j for m in agreed for j in range(m[0], m[0] + m[1])}
    return len({m[0] for m in matches}), len({m[0] for m in agreed}), len(covered)


def bands(at: int, place: int, n_words: int) -> tuple[int, int]:
    """The two overlapping bands of a match's diagonal."""
    width = max(LEAST_BAND, n_words)
    return 2 * ((at - place) // width), 2 * ((at - place + width // 2) // width) + 1


def found_items(docs: DataFrame, benchmark: DataFrame, window: int) -> DataFrame:
    """(row_id, doc_id, item_row, item_id, n_words, n_windows, n_consistent, n_covered): items that share windows with documents (row_id, doc_id, text), by their best band."""
    table = materialise(benchmark_table(benchmark, window), "benchmark-windows")
    hits = document_windows(docs, table).join(table, ["h", "size"]).where("NOT own_only OR doc_values = item_values")
    width = F.greatest(F.lit(LEAST_BAND), F.col("n_words"))
    diagonal = F.col("at") - F.col("place")
    band = F.explode(F.array(2 * F.floor(diagonal / width), 2 * F.floor((diagonal + F.floor(width / 2)) / width) + 1)).alias("band")
    keys = ["row_id", "doc_id", "item_row", "item_id", "n_words", "band"]
    # a band holds at most a few matches for each word of its item
    grouped = hits.select(*keys[:-1], band, F.struct("place", "size", "at", "item_values", "doc_values").alias("match")).groupBy(*keys).agg(F.collect_set("match").alias("matches"))

    def rows(given: dict) -> dict:
        found = [agreement([tuple(m.values()) for m in matches]) for matches in given["matches"]]
        return {k: given[k] for k in keys} | dict(zip(("n_windows", "n_consistent", "n_covered"), zip(*found, strict=True), strict=True))

    told = row_pass(grouped, [*keys, "matches"], "row_id long, doc_id long, item_row long, item_id long, n_words int, band long, n_windows int, n_consistent int, n_covered int", rows)
    best = F.max_by(F.struct("n_windows", "n_consistent", "n_covered"), F.struct("n_covered", "n_consistent", "n_windows", "band")).alias("best")
    return told.groupBy(*keys[:-1]).agg(best).select(*keys[:-1], "best.*")


def contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, coverage: float = COVERAGE) -> DataFrame:
    """(doc_id, item_id, n_windows, n_consistent, n_covered, coverage): each document and item that it holds."""
    found = found_items(with_row_id(docs, "doc_id", "text"), benchmark, window)
    share = F.col("n_covered") / F.col("n_words")
    return found.select("doc_id", "item_id", "n_windows", "n_consistent", "n_covered", share.alias("coverage")).where(F.col("coverage") >= coverage)


def decontaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, coverage: float = COVERAGE) -> DataFrame:
    """The rows of docs, all columns, that hold no item; rows are told by doc_id, length and hash of their text, so equal rows share a verdict."""
    doc_key, text_key = free_name(docs, "doc_key"), free_name(docs, "text_key")
    of_row, of_text = F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.length("text"), "text"), F.xxhash64("text")
    rows = docs.where("text IS NOT NULL").select(of_row.alias("row_id"), of_text.alias("doc_id"), "text")
    found = materialise(found_items(rows, benchmark, window).where(F.col("n_covered") >= coverage * F.col("n_words")).select(F.col("row_id").alias(doc_key), F.col("doc_id").alias(text_key)).distinct(), "contaminated")
    keyed = docs.withColumns({doc_key: of_row, text_key: of_text})
    return keyed.join(found, [doc_key, text_key], "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


def query(spark, sf_dir: str) -> DataFrame:
    return contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
