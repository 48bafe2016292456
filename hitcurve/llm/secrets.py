"""Secret scans: fixed patterns plus a battery of randomness tests.

Base kinds are patterns with a least length. The battery takes every other run of
20 or more token characters, infers its encoding (hex, base32, base64) from the
characters in it, and tests it for randomness: chi-squared uniformity of the
alphabet, runs above and below the alphabet's middle, and serial correlation of
neighbours. Where fewer than FEWEST letters are expected of a kind, the chi-squared
test takes its tail from DRAWS simulated random tokens of the same length. The tests'
least p-value, made uniform for random tokens, is the token's score.

Discoveries are controlled by length: for each encoding and class of length, a
histogram of scores over the whole corpus is kept. Random tokens spread evenly over
scores, so the upper half tells their number; what exceeds it above a threshold is
false. The least threshold with a false share of at most `fdr` is taken; where none
has it, no token of that encoding and length is one.

Null texts count as empty. Repeated rows give repeated results, an empty table
gives none, extra columns are ignored. Spans are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import math
import re
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import added_columns, documents, free_name, row_pass

KINDS = ("assign", "access", "hex", "random")
BINS = 64
FEWEST = 5
DRAWS = 4000
NO_DISCOVERIES = 2.0  # above every score

# fixed values
ASSIGN = re.compile(r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")
KEYWORDS = ("password", "passwd", "secret", "token", "api")

CANDIDATE = re.compile(r"([A-Za-z0-9+/_-]{20,})={0,6}")  # = is padding only: name=VALUE has its value alone
ENCODINGS = {
    "hex": (re.compile(r"(?=.*[0-9])(?=.*[a-fA-F])(?:[0-9a-f]+|[0-9A-F]+)"), "0123456789abcdef"),
    "base32": (re.compile(r"(?=.*[2-7])(?=.*[A-Z])[A-Z2-7]+=*"), "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    "base64": (re.compile(r"(?=.*[0-9])(?=.*[A-Z])(?=.*[a-z])[A-Za-z0-9+/_-]+={0,2}"), "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
}
LENGTH_CLASSES = (20, 24, 32, 48, 64, 128, 256)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed patterns, in order."""
    found = []
    folded = text.lower()
    if any(k in folded for k in KEYWORDS):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 8]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def encoding(token: str) -> str | None:
    return next((name for name, (pattern, _) in ENCODINGS.items() if pattern.fullmatch(token)), None)


def _upper(z: float) -> float:
    return 0.5 * math.erfc(z / math.sqrt(2))


@lru_cache(maxsize=1024)
def simulated_squares(n: int, size: int) -> np.ndarray:
    """Sorted sums of squared letter counts of DRAWS random tokens of n letters."""
    counts = np.random.default_rng(n * 1000 + size).multinomial(n, np.full(size, 1 / size), DRAWS)
    return np.sort((counts**2).sum(axis=1))


def battery(token: str, kind: str) -> dict[str, float]:
    """P-values of the tests, were the token random in its encoding."""
    letters = ENCODINGS[kind][1]
    body = token.rstrip("=")
    if kind == "hex":
        body = body.lower()
    place = {c: i for i, c in enumerate(letters)} | ({"-": 62, "_": 63} if kind == "base64" else {})
    xs = [place[c] for c in body]
    n, size = len(xs), len(letters)
    counts: dict[int, int] = {}
    for x in xs:
        counts[x] = counts.get(x, 0) + 1
    squares = sum(c * c for c in counts.values())
    if n < FEWEST * size:
        uniform = (1 + DRAWS - int(np.searchsorted(simulated_squares(n, size), squares))) / (1 + DRAWS)
    else:
        chi, df = squares * size / n - n, size - 1
        uniform = _upper(((chi / df) ** (1 / 3) - (1 - 2 / (9 * df))) / math.sqrt(2 / (9 * df))) if chi > 0 else 1.0
    ups = [x >= size // 2 for x in xs]
    n1 = sum(ups)
    n0 = n - n1
    runs = 1 + sum(a != b for a, b in zip(ups, ups[1:], strict=False))
    if n1 and n0:
        mean = 1 + 2 * n1 * n0 / n
        spread = (mean - 1) * (mean - 2) / (n - 1)
        in_runs = 2 * _upper(abs(runs - mean) / math.sqrt(spread)) if spread > 0 else 1.0
    else:
        in_runs = 0.0
    mean = sum(xs) / n
    variance = sum((x - mean) ** 2 for x in xs)
    serial = 2 * _upper(abs(sum((a - mean) * (b - mean) for a, b in zip(xs, xs[1:], strict=False)) / variance * math.sqrt(n))) if variance else 0.0
    return {"uniform": uniform, "runs": min(1.0, in_runs), "serial": min(1.0, serial)}


def score(token: str, kind: str) -> float:
    least = min(battery(token, kind).values())
    return 1 - (1 - least) ** 3


def length_class(n: int) -> int:
    return max(i for i, low in enumerate(LENGTH_CLASSES) if n >= low)


def candidates(text: str, taken: list[tuple[int, int, int]]) -> list[tuple[int, int, str, int, float]]:
    """(start, end, encoding, length class, score) of coded runs that no base span touches."""
    found = []
    for m in CANDIDATE.finditer(text):
        # what is too much padding for the encoding doesn't belong to the token
        kind, end = encoding(m[0]), m.end()
        if not kind:
            kind, end = encoding(m[1]), m.end(1)
        if kind and not any(s < end and m.start() < e for s, _, e in taken):
            found.append((m.start(), end, kind, length_class(end - m.start()), score(text[m.start() : end], kind)))
    return found


def histogram(docs: DataFrame) -> DataFrame:
    """(encoding, length_class, bin, n) over all candidates; at most len(ENCODINGS) * len(LENGTH_CLASSES) * BINS rows."""

    def rows(given: dict) -> dict:
        counts: dict[tuple, int] = {}
        for text in given["text"]:
            text = text or ""
            for _, _, kind, size, value in candidates(text, base_spans(text)):
                key = (kind, size, min(BINS - 1, int(value * BINS)))
                counts[key] = counts.get(key, 0) + 1
        return {"encoding": [k[0] for k in counts], "length_class": [k[1] for k in counts], "bin": [k[2] for k in counts], "n": list(counts.values())}

    partial = row_pass(docs, ["text"], "encoding string, length_class int, bin int, n long", rows)
    return partial.groupBy("encoding", "length_class", "bin").agg(F.sum("n").alias("n"))


def thresholds(counts: list, fdr: float = 0.05) -> dict[tuple[str, int], float]:
    """For each encoding and class of length, the least score with a false share of at most fdr."""
    tables: dict[tuple[str, int], list[int]] = {}
    for kind, size, place, n in counts:
        tables.setdefault((kind, size), [0] * BINS)[place] += n
    found = {}
    for key, table in tables.items():
        random = 2 * sum(table[BINS // 2 :])
        for place in range(BINS // 2):
            above = sum(table[place:])
            false = max(0.0, above - random * (1 - place / BINS))
            if above and false <= fdr * above:
                found[key] = max(place / BINS, 0.001)
                break
        else:
            found[key] = NO_DISCOVERIES
    return found


def limits_of(docs: DataFrame, fdr: float = 0.05) -> dict[tuple[str, int], float]:
    return thresholds([tuple(r) for r in histogram(docs).collect()], fdr)


def spans_of(text: str, limits: dict) -> tuple[list, list]:
    """(base spans, all spans) of a text, in order."""
    base = base_spans(text)
    more = [(s, 3, e) for s, e, kind, size, value in candidates(text, base) if value >= limits.get((kind, size), NO_DISCOVERIES)]
    return base, sorted([*base, *more])


def redacted(text: str | None, limits: dict, mark: str) -> str | None:
    """The text with its spans replaced; overlapping spans are replaced once."""
    if text is None:
        return None
    parts, at = [], 0
    for s, _, e in spans_of(text, limits)[1]:
        if s >= at:
            parts += [text[at:s], mark]
        else:
            parts[-2:] = [parts[-2], mark]
        at = max(at, e)
    return "".join([*parts, text[at:]])


def scan(docs: DataFrame, fdr: float = 0.05) -> DataFrame:
    """doc_id, counts, base_sha256 and spans of every text."""
    limits = limits_of(docs, fdr)
    named = lambda spans: ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)

    def rows(given: dict) -> dict:
        out: dict[str, list] = {k: [] for k in ("n_assign", "n_access", "n_hex", "base_sha256", "spans")}
        for text in given["text"]:
            base, spans = spans_of(text or "", limits)
            for i, k in enumerate(("n_assign", "n_access", "n_hex")):
                out[k].append(sum(x[1] == i for x in base))
            out["base_sha256"].append(hashlib.sha256(named(base).encode()).hexdigest())
            out["spans"].append(named(spans))
        return {"doc_id": given["doc_id"]} | out

    return row_pass(docs, ["doc_id", "text"], "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string", rows)


def without_secrets(docs: DataFrame, fdr: float = 0.05, mark: str = "[redacted]") -> DataFrame:
    """The rows of docs, all columns, with secrets in text replaced; n_chars follows the text where there is such a column."""
    limits = limits_of(docs, fdr)
    clean = free_name(docs, "clean_text")
    made = added_columns(docs, ["text"], f"{clean} string", lambda given: {clean: [redacted(x, limits, mark) for x in given["text"]]})
    new = {"text": F.col(clean)} | ({"n_chars": F.length(clean).cast("long")} if "n_chars" in docs.columns else {})
    return made.select(*[new[c].alias(c) if c in new else F.col(f"`{c}`") for c in docs.columns])


def query(spark, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir))
