"""Quality classifier by importance resampling.

Target and raw text are modelled as bags of hashed word unigrams and bigrams. The
raw model counts every document; the target model counts documents labelled good,
at most TARGET_ROWS of them in the order of a hash of their ids. Raw counts are
scaled to the target's size and both get the same pseudo-count, so that n-grams too
rare to be judged weigh nothing. A document's importance is the log ratio summed
over its n-grams; adding Gumbel noise, seeded by doc_id, and taking the k largest
keys samples k documents without replacement in proportion to importance. k is the
share of labelled documents that are good, of all documents, unless given.

The k-th key is found by counting keys in ever finer bins, never by collecting rows.
Null texts weigh nothing. Repeated rows have equal keys and are kept or dropped
together, ties go to smaller ids. A document with several labels is good if all of
them are. Without labels or documents k is 0 or all stay unkept. Extra columns are
ignored; texts are read whole, however long.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import documents, mix, row_pass
from hitcurve.llm.substring_dedup import WordHashes, word_hashes
from hitcurve.storage import materialise

BUCKET_BITS = 18
TARGET_ROWS = 20_000
PSEUDO_COUNT = 8.0


def buckets(words: list[bytes], known: WordHashes) -> np.ndarray:
    """Buckets of unigrams (lower half) and bigrams (upper half)."""
    h = word_hashes(words, known)
    with np.errstate(over="ignore"):
        pairs = mix(h[:-1] * np.uint64(0x9E3779B97F4A7C15) + h[1:])
    shift = np.uint64(64 - BUCKET_BITS)
    return np.concatenate([h >> shift, (pairs >> shift) + np.uint64(1 << BUCKET_BITS)]).astype(np.int64)


def good_labels(labels: DataFrame) -> tuple[DataFrame, float]:
    """Ids labelled good (quality 1, not toxic), and their share of all labelled ids."""
    each = labels.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min(F.coalesce((F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0), F.lit(False))).alias("good"))
    n, good = each.agg(F.count(F.lit(1)), F.sum(F.col("good").cast("long"))).first()
    return each.where("good").select("doc_id"), (good or 0) / n if n else 0.0


def ngram_counts(docs: DataFrame, target_ids: frozenset) -> tuple[np.ndarray, np.ndarray]:
    """Raw and target counts of all buckets; a fixed number of them."""
    shared = docs.sparkSession.sparkContext.broadcast(target_ids)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        total = np.zeros((2, 2 << BUCKET_BITS), np.int64)
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()), strict=True):
                found, n = np.unique(buckets((text.as_py() or b"").lower().split(), known), return_counts=True)
                total[0, found] += n
                if doc_id in shared.value:
                    total[1, found] += n
        seen = np.flatnonzero(total[0])
        yield pa.RecordBatch.from_pydict({"bucket": pa.array(seen, pa.int32()), "raw": pa.array(total[0, seen]), "target": pa.array(total[1, seen])})

    partial = docs.select("doc_id", "text").mapInArrow(count, "bucket int, raw long, target long")
    found = partial.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).toPandas()
    raw, target = np.zeros(2 << BUCKET_BITS), np.zeros(2 << BUCKET_BITS)
    raw[found["bucket"]], target[found["bucket"]] = found["raw"], found["target"]
    return raw, target


def log_ratios(raw: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Log ratio of target to raw for each bucket, unigrams and bigrams each normed on their own."""
    out = np.zeros(len(raw))
    for part in (slice(0, len(raw) // 2), slice(len(raw) // 2, None)):
        r, t = raw[part], target[part]
        if r.sum() and t.sum():
            out[part] = np.log((t + PSEUDO_COUNT) / (r * (t.sum() / r.sum()) + PSEUDO_COUNT))
    return out


def gumbel(doc_id: int | None, seed: int) -> float:
    u = ((xxhash.xxh64_intdigest(str(doc_id), seed) >> 11) + 0.5) / (1 << 53)
    return float(-np.log(-np.log(u)))


def weighted(docs: DataFrame, ratios: np.ndarray, seed: int) -> DataFrame:
    """doc_id, log_weight and gumbel_key of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(ratios)
    known = WordHashes()

    def rows(given: dict) -> dict:
        found = [buckets((x or b"").lower().split(), known) for x in given["text"]]
        logs = [float(shared.value[b].sum()) for b in found]
        keys = [w + gumbel(i, seed) for i, w in zip(given["doc_id"], logs, strict=True)]
        return {"doc_id": given["doc_id"], "log_weight": logs, "gumbel_key": keys}

    return row_pass(docs, ["doc_id", "text"], "doc_id long, log_weight double, gumbel_key double", rows, binary=("text",))


def top_k(keyed: DataFrame, k: int, bins: int = 4096, rounds: int = 4) -> DataFrame:
    """Add `kept`: the row is among the k largest by (gumbel_key, smaller doc_id)."""
    key = F.col("gumbel_key")
    n, low, high = keyed.agg(F.count(F.lit(1)), F.min(key), F.max(key)).first()
    if k <= 0 or not n:
        return keyed.withColumn("kept", F.lit(False))
    if k >= n:
        return keyed.withColumn("kept", F.lit(True))
    rest = k
    for _ in range(rounds):
        width = (high - low) / bins
        if width <= 0 or low + width == low:
            break
        place = F.least(F.lit(bins - 1), F.floor((key - low) / width))
        counts = dict(keyed.where((key >= low) & (key <= high)).groupBy(place.alias("b")).count().collect())
        for b in range(bins - 1, -1, -1):
            if counts.get(b, 0) >= rest:
                break
            rest -= counts.get(b, 0)
        # rows of the bin itself: their own bounds, free of rounding
        low, high = keyed.where((key >= low) & (key <= high) & (place == b)).agg(F.min(key), F.max(key)).first()
    edge = keyed.where((key >= low) & (key <= high)).orderBy(F.desc(key), F.asc_nulls_last("doc_id")).limit(rest)
    last_key, last_id = edge.orderBy(key, F.desc_nulls_first("doc_id")).select("gumbel_key", "doc_id").first()
    tie = F.lit(True) if last_id is None else F.coalesce(F.col("doc_id") <= last_id, F.lit(False))
    return keyed.withColumn("kept", (key > last_key) | ((key == last_key) & tie))


def resample(docs: DataFrame, labels: DataFrame, k: int | None = None, seed: int = 7) -> DataFrame:
    """doc_id, log_weight, gumbel_key and kept of every row."""
    good, share = good_labels(labels)
    ids = frozenset(r[0] for r in good.orderBy(F.xxhash64("doc_id"), "doc_id").limit(TARGET_ROWS).collect())
    ratios = log_ratios(*ngram_counts(docs, ids))
    keyed = materialise(weighted(docs, ratios, seed), "importance")
    return top_k(keyed, round(share * keyed.count()) if k is None else k)


def query(spark, sf_dir: str) -> DataFrame:
    return resample(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))
