"""Substring deduplication by seed and extend.

A word that lies in a window of `window` words whose sequence also starts in a
document with a smaller doc_id is removed; windows are judged on the input.

Seeds: every window contains the least of its k-word hashes, its anchor; two equal
windows have equal anchors at equal offsets. Only anchors are compared over the
whole corpus, about two of every `window - k + 2` words. Those that a smaller
document also holds are extended both ways: each window around such an anchor is
hashed (96 bits) and compared, and runs of matching windows join into maximal
repeats. Grouping keeps one smallest document for each hash, so that no pairs of
documents are listed, however many share a passage. Exact copies collapse first: the
smallest document of each text is searched, the others lose every word that a window
covers.

Null texts count as empty. Documents below `window` words lose nothing. Rows that
share a doc_id don't remove each other's words. Repeated rows give repeated results,
an empty table gives none, extra columns are ignored. A null doc_id is treated as
larger than all others.
"""

from __future__ import annotations

import hashlib

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import documents, row_pass, window_hashes
from hitcurve.storage import discard, materialise

LAST_ID = (1 << 63) - 1
ANCHOR_WORDS = 7
WINDOW = 13
BROADCAST_ROWS = 1_000_000  # of 20 bytes
#: odd multipliers of the window hashes
A0, A1, A2 = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9


class WordHashes(dict):
    """XXH64 of words; keeps the first ones, as many as `most`."""

    def __init__(self, most: int = 1 << 19) -> None:
        super().__init__()
        self.most = most

    def __missing__(self, word: bytes) -> int:
        h = xxhash.xxh64_intdigest(word)
        if len(word) < 64 and len(self) < self.most:
            self[word] = h
        return h


def word_hashes(words: list[bytes], known: WordHashes) -> np.ndarray:
    return np.array([known[w] for w in words], np.uint64)


def anchor_of_windows(h: np.ndarray, window: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(k-word hashes, for each window the place of its least k-word hash, the last one among equals)."""
    grams = window_hashes(h, k, A0)
    span = window - k + 1
    n = len(grams) - span + 1
    if n <= 0:
        return grams, np.empty(0, np.int64)
    best, place = grams[:n].copy(), np.arange(n)
    for j in range(1, span):
        later = grams[j : j + n]
        better = later <= best
        best = np.where(better, later, best)
        place = np.where(better, np.arange(j, j + n), place)
    return grams, place


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text, doc (doc_id, null last) and hashes th, tm of the text; (doc, th) tells rows apart but for exact repeats."""
    return docs.select("doc_id", "text", F.coalesce("doc_id", F.lit(LAST_ID)).alias("doc"), F.xxhash64("text").alias("th"), F.hash("text").alias("tm"))


def copied_texts(rows_of: DataFrame) -> DataFrame:
    """(th, tm, first): texts that several documents hold, and the smallest of these."""
    groups = rows_of.groupBy("th", "tm").agg(F.min("doc").alias("first"), F.max("doc").alias("last"))
    return materialise(groups.where("first < last").drop("last"), "copied-texts")


def with_first(rows_of: DataFrame, copied: DataFrame) -> DataFrame:
    """Add `copy`: a smaller document has the same text."""
    side = F.broadcast(copied) if copied.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else copied
    return rows_of.join(side, ["th", "tm"], "left").withColumn("copy", F.coalesce(F.col("doc") > F.col("first"), F.lit(False))).drop("first", "tm")


def document_anchors(rows_of: DataFrame, window: int, k: int) -> DataFrame:
    """(doc, th, anchors): the distinct anchors of each text."""
    known = WordHashes()

    def rows(given: dict) -> dict:
        anchors = []
        for text in given["text"]:
            grams, place = anchor_of_windows(word_hashes((text or b"").split(), known), window, k)
            anchors.append(np.unique(grams[np.unique(place)]).view(np.int64))
        return {"doc": given["doc"], "th": given["th"], "anchors": anchors}

    return row_pass(rows_of, ["doc", "th", "text"], "doc long, th long, anchors array<long>", rows, binary=("text",))


def shared_anchors(anchors: DataFrame) -> DataFrame:
    """(doc, th, shared): the anchors of each text that another document holds too."""
    single = anchors.select("doc", "th", F.explode("anchors").alias("anchor"))
    counted = single.groupBy("anchor").agg(F.min("doc").alias("least"), F.max("doc").alias("last"))
    # a table of its own, so that the join may split an anchor that very many documents hold
    held = materialise(counted.where("least < last").select("anchor"), "held-anchors")
    return single.join(held, "anchor").groupBy("doc", "th").agg(F.collect_list("anchor").alias("shared"))


def anchored_windows(seeded: DataFrame, window: int, k: int) -> DataFrame:
    """(doc, th, w1, w2, pos): hashes (64 and 32 bits) and places of the windows around shared anchors."""
    known = WordHashes()
    names = ("doc", "th", "w1", "w2", "pos")

    def rows(given: dict) -> dict:
        out: dict[str, list] = {n: [] for n in names}
        for doc, th, text, shared in zip(given["doc"], given["th"], given["text"], given["shared"], strict=True):
            h = word_hashes((text or b"").split(), known)
            grams, place = anchor_of_windows(h, window, k)
            at = np.flatnonzero(np.isin(grams[place].view(np.int64), np.array(shared, np.int64)))
            if len(at):
                found = (np.full(len(at), doc), np.full(len(at), th), window_hashes(h, window, A1)[at].view(np.int64), (window_hashes(h, window, A2)[at] >> np.uint64(32)).astype(np.uint32).view(np.int32), at.astype(np.int32))
                for n, values in zip(names, found, strict=True):
                    out[n].append(values)
        return {n: np.concatenate(x) if x else [] for n, x in out.items()}

    return row_pass(seeded, ["doc", "th", "text", "shared"], "doc long, th long, w1 long, w2 int, pos int", rows, binary=("text",))


def repeated_windows(windows: DataFrame) -> DataFrame:
    """(doc, th, positions): places of the windows that also start in a smaller document."""
    counted = windows.groupBy("w1", "w2").agg(F.min("doc").alias("least"), F.max("doc").alias("last"))
    least = materialise(counted.where("least < last").drop("last"), "repeated-keys")
    found = windows.join(least, ["w1", "w2"]).where("least < doc").select("doc", "th", "pos")
    return found.groupBy("doc", "th").agg(F.collect_list("pos").alias("positions"))


def runs(positions: np.ndarray, window: int) -> list[tuple[int, int]]:
    """Maximal repeats: [start, end) word spans covered by windows at the positions."""
    p = np.unique(positions)
    if not len(p):
        return []
    cut = np.flatnonzero(np.diff(p) > window)
    starts, ends = np.r_[p[0], p[cut + 1]], np.r_[p[cut], p[-1]] + window
    return list(zip(starts.tolist(), ends.tolist(), strict=True))


def deduplicated(docs: DataFrame, window: int = WINDOW, k: int = ANCHOR_WORDS, texts: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, n_repeats and kept_sha256 of every row; with texts also the kept text and the spans removed."""
    if not 0 < k <= window:
        raise ValueError("anchors must fit into a window")
    spark, keys = docs.sparkSession, ["doc", "th"]
    rows_of = with_first(keyed(docs), copied_texts(keyed(docs)))
    firsts = rows_of.where("NOT copy")
    anchors, anchors_at = materialise(document_anchors(firsts, window, k), "anchors", with_path=True)
    shared, shared_at = materialise(shared_anchors(anchors), "shared-anchors", with_path=True)
    discard(spark, anchors_at)
    seeded = firsts.select(*keys, "text").join(shared, keys)
    windows, windows_at = materialise(anchored_windows(seeded, window, k), "windows", with_path=True)
    discard(spark, shared_at)
    repeated = materialise(repeated_windows(windows), "repeated-windows")
    discard(spark, windows_at)

    def rows(given: dict) -> dict:
        out: dict[str, list] = {n: [] for n in ("n_words", "n_removed", "n_repeats", "kept_sha256", "kept_text", "spans")}
        for text, copy, positions in zip(given["text"], given["copy"], given["positions"], strict=True):
            words = (text or b"").split()
            if copy:
                spans = [(0, len(words))] if len(words) >= window else []
            else:
                spans = runs(np.array(positions or [], np.int64), window)
            kept, at = [], 0
            for start, end in spans:
                kept += words[at:start]
                at = end
            kept = b" ".join([*kept, *words[at:]])
            out["n_words"].append(len(words))
            out["n_removed"].append(sum(e - s for s, e in spans))
            out["n_repeats"].append(len(spans))
            out["kept_sha256"].append(hashlib.sha256(kept).hexdigest())
            if texts:
                out["kept_text"].append(kept.decode("utf-8", "replace"))
                out["spans"].append([{"start": s, "end": e} for s, e in spans])
        return {"doc_id": given["doc_id"]} | out

    joined = rows_of.join(repeated, keys, "left")
    more = ", kept_text string, spans array<struct<start: int, end: int>>" if texts else ""
    return row_pass(joined, ["doc_id", "text", "copy", "positions"], "doc_id long, n_words long, n_removed long, n_repeats long, kept_sha256 string" + more, rows, binary=("text",))


def query(spark, sf_dir: str) -> DataFrame:
    return deduplicated(documents(spark, sf_dir)).drop("n_repeats")


ORACLE = r"""
WITH src AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
wins AS (SELECT rid, doc_id, p AS pos, words[p:p + 12] AS win FROM (SELECT rid, doc_id, words, unnest(range(1, len(words) - 11)) AS p FROM src WHERE len(words) >= 13)),
hits AS (SELECT rid, pos FROM (SELECT rid, pos, doc_id, min(doc_id) OVER (PARTITION BY win) AS least FROM wins) WHERE least < doc_id),
gone AS (SELECT DISTINCT rid, unnest(range(pos, pos + 13)) AS spot FROM hits),
lost AS (SELECT rid, list(spot) AS spots FROM gone GROUP BY rid)
SELECT doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(coalesce(len(spots), 0) AS BIGINT) AS n_removed,
  sha256(coalesce(array_to_string(CASE WHEN spots IS NULL THEN words
    ELSE list_transform(list_filter(range(1, len(words) + 1), lambda i: NOT list_contains(spots, i)), lambda i: words[i]) END, ' '), '')) AS kept_sha256
FROM src LEFT JOIN lost USING (rid)
"""
