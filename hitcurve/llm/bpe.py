"""BPE encoding and decoding with a contiguous rank array per word.

Normalising and splitting follow the vocabulary file (canonical composition, white
space to a space, lower case; letters, single digits, other runs; bytes as
characters; a word-end mark on the last). Each short word holds its part
boundaries and the ranks of adjacent pairs in flat lists: the least rank is found
by a scan, its boundary is deleted and the ranks beside it are refreshed. Words
beyond SHORT parts keep the same order of merges with a heap, so that they take
no quadratic time.

Null texts count as empty and give no ids. Repeated rows give repeated results,
an empty table gives none, extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import unicodedata

import regex
from pyspark.sql import DataFrame

from hitcurve.llm.common import documents, row_pass

SHORT = 128
CACHED_WORDS = 1 << 17
NO_RANK = 1 << 60


def default_vocabulary() -> str:
    from hitcurve import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_characters() -> list[str]:
    """The printable character that stands for each byte: itself where Latin-1 prints it, else the next free one from 256 on."""
    plain = {*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


def load_vocabulary(path: str) -> dict:
    """Pieces, pair ranks and special tokens of a vocabulary file with word ends."""
    with open(path, encoding="utf-8") as f:
        stored = json.load(f)
    ids = stored["model"]["vocab"]
    end = stored["model"]["end_of_word_suffix"]
    pairs = {}
    for rank, (a, b) in enumerate(stored["model"]["merges"]):
        pairs[ids[a], ids[b]] = (rank, ids[a + b])
    special = {t["content"]: t["id"] for t in stored["added_tokens"]}
    pieces = [""] * (max([*ids.values(), *special.values()]) + 1)
    for text, i in [*ids.items(), *special.items()]:
        pieces[i] = text
    split = stored["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"].replace(r"\s", r"\p{White_Space}")
    chars = byte_characters()
    return {"pairs": pairs, "pieces": pieces, "special": special, "split": split, "byte_ids": [ids[c] for c in chars], "last_ids": [ids[c + end] for c in chars]}


def merge_short(parts: list[int], pairs: dict) -> list[int]:
    """Merge by scanning the rank array for its first minimum."""
    none = (NO_RANK, -1)
    ranks = [pairs.get(p, none)[0] for p in zip(parts, parts[1:], strict=False)]
    while ranks:
        least = min(ranks)
        if least == NO_RANK:
            break
        i = ranks.index(least)
        parts[i] = pairs[parts[i], parts[i + 1]][1]
        del parts[i + 1], ranks[i]
        if i:
            ranks[i - 1] = pairs.get((parts[i - 1], parts[i]), none)[0]
        if i < len(ranks):
            ranks[i] = pairs.get((parts[i], parts[i + 1]), none)[0]
    return parts


def merge_long(parts: list[int], pairs: dict) -> list[int]:
    """The same merges for a long word: candidates wait in a heap by rank and place."""
    n = len(parts)
    after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
    heap = []

    def offer(i: int) -> None:
        if i >= 0 and after[i] < n and (found := pairs.get((parts[i], parts[after[i]]))):
            heapq.heappush(heap, (found[0], i, parts[i], parts[after[i]]))

    for i in range(n - 1):
        offer(i)
    while heap:
        _, i, a, b = heapq.heappop(heap)
        j = after[i]
        if not alive[i] or parts[i] != a or j >= n or parts[j] != b:
            continue
        parts[i], alive[j], after[i] = pairs[a, b][1], False, after[j]
        if after[j] < n:
            before[after[j]] = i
        offer(before[i])
        offer(i)
    return [p for p, kept in zip(parts, alive, strict=True) if kept]


class Encoder:
    """Encodes and decodes texts; words met before come from a cache that takes no more when full."""

    def __init__(self, vocabulary: dict) -> None:
        self.v = vocabulary
        self.words: dict[str, tuple[int, str, str]] = {}
        self.find = regex.compile(vocabulary["split"]).findall
        self.space = regex.compile(r"\p{White_Space}+")
        self.special = regex.compile("|".join(map(regex.escape, vocabulary["special"])) or r"(?!)")

    def word_ids(self, word: str) -> list[int]:
        data = word.encode()
        parts = [self.v["byte_ids"][b] for b in data]
        parts[-1] = self.v["last_ids"][data[-1]]
        return (merge_short if len(parts) <= SHORT else merge_long)(parts, self.v["pairs"])

    def words_of(self, text: str) -> list[str]:
        if not text.isascii() and not unicodedata.is_normalized("NFC", text):
            text = unicodedata.normalize("NFC", text)
        # the last sigma of a word is no case of its own here
        return self.find(self.space.sub(" ", text).replace("Σ", "σ").lower())

    def _word(self, word: str) -> tuple[int, str, str]:
        ids = self.word_ids(word)
        made = (len(ids), " ".join(map(str, ids)), " ".join(self.v["pieces"][i] for i in ids))
        if len(word) <= 64 and len(self.words) < CACHED_WORDS:
            self.words[word] = made
        return made

    def coded(self, text: str | None) -> list[tuple[int, str, str]]:
        """(ids, their decimals, their pieces) of each word and special token, in order."""
        text, out, at = text or "", [], 0
        spans = [(m.start(), m.end(), m[0]) for m in self.special.finditer(text)] if "<|" in text else []
        for start, end, token in [*spans, (len(text), len(text), None)]:
            known = self.words
            out += [known.get(w) or self._word(w) for w in self.words_of(text[at:start])]
            if token:
                out.append((1, str(self.v["special"][token]), token))
            at = end
        return out

    def encode(self, text: str | None) -> list[int]:
        return [int(i) for _, ids, _ in self.coded(text) for i in ids.split()]

    def decode(self, ids: list[int]) -> str:
        """Pieces joined by a space: the vocabulary file names no decoder."""
        return " ".join(self.v["pieces"][i] for i in ids)


def encoded(docs: DataFrame, vocabulary_path: str | None = None, texts: bool = False) -> DataFrame:
    """doc_id, n_tokens and digests of ids and decoded text; with texts also ids and decoded."""
    shared = docs.sparkSession.sparkContext.broadcast(load_vocabulary(vocabulary_path or default_vocabulary()))
    held: list[Encoder] = []

    def rows(given: dict) -> dict:
        if not held:
            held.append(Encoder(shared.value))
        out = {"doc_id": given["doc_id"], "n_tokens": [], "ids_sha256": [], "decoded_sha256": [], "ids": [], "decoded": []}
        for text in given["text"]:
            parts = held[0].coded(text)
            ids, decoded = " ".join(p[1] for p in parts), " ".join(p[2] for p in parts)
            out["n_tokens"].append(sum(p[0] for p in parts))
            out["ids_sha256"].append(hashlib.sha256(ids.encode()).hexdigest())
            out["decoded_sha256"].append(hashlib.sha256(decoded.encode()).hexdigest())
            if texts:
                out["ids"].append([int(i) for i in ids.split()])
                out["decoded"].append(decoded)
        return out

    more = ", ids array<int>, decoded string" if texts else ""
    return row_pass(docs, ["doc_id", "text"], "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + more, rows)


def query(spark, sf_dir: str) -> DataFrame:
    return encoded(documents(spark, sf_dir))
