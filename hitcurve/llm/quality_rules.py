"""Quality rules as a bitmask ledger.

Every rule is evaluated once per text; measurements and failure bits are stored,
and versioned policies and ablations are bitwise work on the stored bits.

Null texts count as empty: no words, so the least-words rule fails them. Repeated
rows give repeated results, an empty table gives an empty ledger, and extra
columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import added_columns, mix, row_pass, window_hashes

SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"
LEDGER = "doc_id long, n_words long, word_chars long, n_symbols long, n_lines long, n_dup_lines long, n_repeat_words long"

#: Bit of each rule in the ledger.
RULES = {"few_words": 0, "repeated_words": 1, "symbols": 2, "repeated_lines": 3, "word_length": 4}

#: Rules that each policy version applies.
POLICIES = {"base": ("few_words", "repeated_words"), "v1": ("few_words", "repeated_words", "symbols", "repeated_lines", "word_length")}


def repeated_words(words: list, k: int = 5) -> int:
    """Words that lie in a k-word window found at least twice."""
    if len(words) <= k:
        return 0
    ids: dict = {}
    h = mix(np.array([ids.setdefault(w, len(ids)) for w in words], np.uint64) + np.uint64(1))
    windows = window_hashes(h, k, 0xD6E8FEB86659FD93)
    order = np.argsort(windows, kind="stable")
    equal = windows[order[1:]] == windows[order[:-1]]
    if not equal.any():
        return 0
    twice = np.zeros(len(windows) + 1, bool)
    twice[order[1:][equal]] = True
    twice[order[:-1][equal]] = True
    edges = np.zeros(len(words) + 1, np.int64)
    starts = np.flatnonzero(twice)
    np.add.at(edges, starts, 1)
    np.add.at(edges, starts + k, -1)
    return int((np.cumsum(edges)[:-1] > 0).sum())


def measure(data: bytes | None) -> tuple[int, ...]:
    """n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words of one text."""
    data = data or b""
    text, words = data.decode("utf-8", "replace"), data.split()
    lines = [x for x in data.split(b"\n") if x.strip()]
    return (
        len(words),
        len(text) - sum(text.count(c) for c in SPACES),
        sum(text.count(c) for c in SYMBOLS),
        len(lines),
        len(lines) - len(set(lines)),
        repeated_words(words),
    )


def measurements(docs: DataFrame) -> DataFrame:
    """The measurements of every text; one row for each row of docs."""

    def rows(given: dict) -> dict:
        found = list(zip(*map(measure, given["text"]), strict=True))
        return {"doc_id": given["doc_id"]} | dict(zip(["n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words"], found, strict=True))

    return row_pass(docs, ["doc_id", "text"], LEDGER, rows, binary=("text",))


def failure_bits(symbols_per_word: float = 0.5, dup_line_share: float = 0.5, shortest: float = 1.5, longest: float = 40.0, prefix: str = "") -> Column:
    """All rules evaluated once, as bits of a long."""
    col = lambda name: F.col(prefix + name)
    n, per = col("n_words"), F.greatest(col("n_words"), F.lit(1))
    failed = {
        "few_words": n < 10,
        "repeated_words": 100 * col("n_repeat_words") > 20 * n,
        "symbols": col("n_symbols") > symbols_per_word * n,
        "repeated_lines": (col("n_lines") >= 4) & (col("n_dup_lines") > dup_line_share * col("n_lines")),
        "word_length": (n > 0) & ((col("word_chars") / per < shortest) | (col("word_chars") / per > longest)),
    }
    bits = F.lit(0).cast("long")
    for name, bit in RULES.items():
        bits = bits.bitwiseOR(F.when(failed[name], F.lit(1 << bit)).otherwise(F.lit(0)).cast("long"))
    return bits


def ledger(docs: DataFrame) -> DataFrame:
    """Measurements and failure bits of every document."""
    return measurements(docs).withColumn("fail_bits", failure_bits())


def passing(docs: DataFrame, policy: str) -> DataFrame:
    """The rows of docs, all columns, that fail no rule of the policy."""
    measured = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words")
    prefix = "rule_"
    while {f"{prefix}{n}" for n in measured} & {c.lower() for c in docs.columns}:
        prefix += "_"
    names = [f"{prefix}{n}" for n in measured]
    marked = added_columns(docs, ["text"], ", ".join(f"{n} long" for n in names), lambda given: dict(zip(names, zip(*map(measure, given["text"]), strict=True), strict=True)), binary=("text",))
    return marked.where(failure_bits(prefix=prefix).bitwiseAND(F.lit(mask(policy))) == 0).drop(*names)


def mask(policy: str) -> int:
    return sum(1 << RULES[x] for x in POLICIES[policy])


def apply_policy(stored: DataFrame, policy: str) -> DataFrame:
    """Add `kept`: no rule of the policy fails."""
    return stored.withColumn("kept", F.col("fail_bits").bitwiseAND(F.lit(mask(policy))) == 0)


def ablation(stored: DataFrame, policy: str) -> DataFrame:
    """For each rule of a policy: documents it fails, and documents that only it fails (kept again without it)."""
    within = F.col("fail_bits").bitwiseAND(F.lit(mask(policy)))
    counts = stored.agg(
        F.count(F.lit(1)).alias("n_docs"),
        *[F.sum((within.bitwiseAND(F.lit(1 << RULES[x])) != 0).cast("long")).alias(f"f_{x}") for x in POLICIES[policy]],
        *[F.sum((within == (1 << RULES[x])).cast("long")).alias(f"o_{x}") for x in POLICIES[policy]],
    )
    parts = ", ".join(f"'{x}', coalesce(f_{x}, 0), coalesce(o_{x}, 0)" for x in POLICIES[policy])
    return counts.selectExpr("n_docs", f"stack({len(POLICIES[policy])}, {parts}) as (rule, n_failed, n_failed_alone)")


def query(spark, sf_dir: str) -> DataFrame:
    from hitcurve.llm.common import documents

    stored = apply_policy(ledger(documents(spark, sf_dir)), "v1")
    return stored.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        (F.col("fail_bits").bitwiseAND(F.lit(mask("base"))) != 0).alias("base_failed"), "kept", "fail_bits",
    )


def ablation_query(spark, sf_dir: str) -> DataFrame:
    from hitcurve.llm.common import documents

    return ablation(ledger(documents(spark, sf_dir)), "v1")


WORDS_SQL = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

LEDGER_SQL = rf"""
WITH src AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text, {WORDS_SQL} AS words FROM {{table}}),
wins AS (SELECT rid, unnest(range(1, len(words) - 3)) AS pos, words FROM src WHERE len(words) >= 5),
keyed AS (SELECT rid, pos, words[pos:pos + 4] AS win FROM wins),
twice AS (SELECT rid, pos, count(*) OVER (PARTITION BY rid, win) AS n FROM keyed),
spots AS (SELECT DISTINCT rid, unnest(range(pos, pos + 5)) AS spot FROM twice WHERE n >= 2),
reps AS (SELECT rid, count(*) AS n_repeat_words FROM spots GROUP BY rid),
lines AS (SELECT rid, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM src),
led AS (SELECT s.rid, doc_id, text, CAST(len(words) AS BIGINT) AS n_words, CAST(length(array_to_string(words, '')) AS BIGINT) AS word_chars,
  CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(len(ls) AS BIGINT) AS n_lines, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines,
  CAST(coalesce(n_repeat_words, 0) AS BIGINT) AS n_repeat_words
  FROM src s JOIN lines USING (rid) LEFT JOIN reps USING (rid)),
bits AS (SELECT *, CAST(n_words < 10 AS BIGINT) + 2 * CAST(100 * n_repeat_words > 20 * n_words AS BIGINT) + 4 * CAST(n_symbols > 0.5 * n_words AS BIGINT)
  + 8 * CAST(n_lines >= 4 AND n_dup_lines > 0.5 * n_lines AS BIGINT)
  + 16 * CAST(coalesce(n_words > 0 AND (word_chars / nullif(n_words, 0) < 1.5 OR word_chars / nullif(n_words, 0) > 40), false) AS BIGINT) AS fail_bits FROM led),
verdict AS (SELECT *, fail_bits & 3 <> 0 AS base_failed FROM bits)
"""

ORACLE = LEDGER_SQL.replace("{table}", "documents") + "SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, fail_bits = 0 AS kept, fail_bits FROM verdict"

ABLATION_ORACLE = LEDGER_SQL.replace("{table}", "documents") + " UNION ALL ".join(
    f"SELECT (SELECT count(*) FROM verdict) AS n_docs, '{name}' AS rule, CAST(count(*) FILTER (fail_bits & {1 << bit} <> 0) AS BIGINT) AS n_failed, CAST(count(*) FILTER (fail_bits = {1 << bit}) AS BIGINT) AS n_failed_alone FROM verdict"
    for name, bit in RULES.items()
)
