"""Language-model scores by online logistic context mixing over running text.

A text is a sequence of words (A-Z lower-cased) and one end. The HEAD commonest words of
the training texts that they hold HEAD_LEAST times or more, the end as one of them, and
an escape for all others have codes of bits from a Huffman tree of their counts, so a text is a sequence of bits, about eleven a word. Every
bit is predicted in six contexts that cross words: none, the text's class, the last word,
the last two, the last three, and the word before the last. Each context and place in the
tree has a slot, hashed but for the first two, with the zeros and ones that all training
texts showed there. The stretched probabilities of the six are mixed by weights that a
gate chooses, the evidence of the three longest contexts. Gated weights are learned from
every bit of every word of the training texts, with its own count left out; in every text they are refined online,
each block of words after it is scored. The class of a text is its commonest head word
hashed to one of CLASSES, and is paid for first.

Other words are paid by their share of the training texts' words below the head; words
that no training text has, together worth what words seen once are worth (Good and
Turing), are spelled by the same mixing over the bits of their letters, with six
contexts of letters, learned from the distinct training words below the head.

Counts, costs and the sums of learning are whole numbers, and refinement looks at nothing
outside its text: scores are the same for any partitioning. Tables have sizes of their
own, by parameters here; what counts words, and the words below the head, grow with the
corpus and stay in Spark tables. Long texts are taken in blocks and long words in
pieces of letters, so neither needs memory beyond a row's own length.

Null texts count as empty: one end. A null doc_id counts as the empty string where
training texts are chosen. Repeated rows count and are scored each on its own,
empty tables give no rows, extra columns are ignored. Without training texts every
place is undecided and words are spelled.
"""

from __future__ import annotations

import heapq
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.llm.common import documents, with_row_id
from hitcurve.storage import materialise

HEAD = 1 << 16
HEAD_LEAST = 4  # times that a word of the head was seen at least
CLASSES = 16
WORD_BITS = (22, 21, 21, 20)  # slots of the hashed tables of word contexts
LETTER_BITS = 18  # of letter contexts
HELD_WORDS = 1 << 19
CHUNK = 1 << 16
COUNT_BITS = 5 << 19  # bits counted at a time
GROUP = 1 << 13  # words or letters whose features are made at a time
LEARNT = 1 << 16  # words at a time whose derivatives are added
SLICE_TOKENS = 1 << 17
FIRST_BLOCK, MOST_BLOCK = 16, 512  # words of a block: from the first, twice as many each up to the most
STEADY = 100.0  # evidence that a text's own refinement starts against
PRIOR = 0.4
SURE = 14  # a state holds both counts up to this many bits, their ratio beyond
SCALE = 16  # of a stretched probability
LEVELS = 64  # of a mixed one
COST = 1 << 16  # a bit's cost
ESCAPE = 0
PREFIX, OVERLAP = 12, 16
LETTERS = 1 << 14
U32 = np.uint32


def held_out(doc_id: int | None) -> bool:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % 7 == 2


def is_held_out():
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 7 == 2


def tokens(text: bytes | None) -> list[bytes]:
    """Words and the end, which is the empty word."""
    return [*(text or b"").lower().split(), b""]


# ---------------------------------------------------------------- states of slots


def _states() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each state: its stretched probability (int, SCALE a unit), evidence class and, for both bits, the state without one such bit; and the state of small counts."""
    pair = np.zeros((SURE + 1, SURE + 1), np.int64)
    counts = [(a, b) for n in range(SURE + 1) for a in range(n + 1) for b in (n - a,)]
    for i, (a, b) in enumerate(counts):
        pair[a, b] = i
    few = len(counts)
    x = np.zeros(256)
    x[:few] = [np.log((b + PRIOR) / (a + PRIOR)) for a, b in counts]
    x[few:] = np.linspace(-8.5, 8.5, 256 - few)
    total = np.array([a + b for a, b in counts] + [SURE + 1] * (256 - few))
    less = np.tile(np.arange(256), (2, 1))
    for i, (a, b) in enumerate(counts):
        less[0, i], less[1, i] = pair[max(a - 1, 0), b], pair[a, max(b - 1, 0)]
    return np.rint(x * SCALE).astype(np.int16), np.searchsorted([1, 2, 4], total, side="right").astype(np.uint8), less.astype(np.uint8), pair


X_OF, EVIDENCE_OF, LESS, PAIR = _states()
#: The same by bit and state, that bit left out.
X_LESS, EVIDENCE_LESS = X_OF[LESS].ravel(), EVIDENCE_OF[LESS].ravel()
X_FLOAT = X_OF.astype(np.float32)
FEW = (SURE + 1) * (SURE + 2) // 2
P_OF = 1 / (1 + np.exp(-np.arange(-12 * LEVELS, 12 * LEVELS + 1) / LEVELS))
#: By bit and level: cost, error and spread of a prediction, whole numbers all.
COST_OF = np.rint(-np.log2(np.stack([1 - P_OF, P_OF])) * COST).astype(np.int64)
ERROR_OF = np.rint(np.stack([-P_OF, 1 - P_OF]) * 1024).astype(np.int32)
SPREAD_OF = np.rint(P_OF * (1 - P_OF) * 256).astype(np.float64)


def state_of(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    few = zeros + ones <= SURE
    level = np.rint((np.log((ones + PRIOR) / (zeros + PRIOR)) + 8.5) / 17 * (255 - FEW))
    return np.where(few, PAIR[np.where(few, zeros, 0), np.where(few, ones, 0)], FEW + np.clip(level, 0, 255 - FEW)).astype(np.uint8)


def level_of(mixed: np.ndarray) -> np.ndarray:
    return np.clip(np.rint(mixed * (LEVELS / SCALE)), -12 * LEVELS, 12 * LEVELS).astype(np.int64) + 12 * LEVELS


def scrambled(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser of 32 bits."""
    x = x ^ (x >> U32(16))
    x = x * U32(0x85EBCA6B)
    x = x ^ (x >> U32(13))
    x = x * U32(0xC2B2AE35)
    return x ^ (x >> U32(16))


# ---------------------------------------------------------------- codes


class Code:
    """Bits of each symbol: places in a binary tree and the turns taken there."""

    def __init__(self, paths: list[tuple[list[int], list[int]]], places: int) -> None:
        self.length = np.array([len(p) for p, _ in paths], np.int64)
        self.start = np.cumsum(self.length) - self.length
        self.place = np.array([x for p, _ in paths for x in p], np.int32)
        self.turn = np.array([x for _, t in paths for x in t], np.uint8)
        self.key = scrambled(np.arange(1, max(places, 1) + 1, dtype=U32) * U32(0x9E3779B1))[self.place] if len(self.place) else np.zeros(0, U32)
        self.places = max(places, 1)

    def bits(self, symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bits of each symbol, positions in the code's flat arrays of all their bits)."""
        n = self.length[symbols]
        ends = np.cumsum(n)
        return n, np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(self.start[symbols] - (ends - n), n)


def huffman(counts: list[int]) -> Code:
    """Code of least mean length; equal counts are taken in order."""
    n = len(counts)
    if n < 2:
        return Code([([], [])] * n, 0)
    heap = [(c, i) for i, c in enumerate(counts)]
    heapq.heapify(heap)
    above, turn, new = [0] * (2 * n - 1), [0] * (2 * n - 1), n
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        above[a[1]] = above[b[1]] = new
        turn[b[1]] = 1
        heapq.heappush(heap, (a[0] + b[0], new))
        new += 1
    paths = []
    for x in range(n):
        places, turns = [], []
        while x != new - 1:
            turns.append(turn[x])
            x = above[x]
            places.append(x - n)
        paths.append((places[::-1], turns[::-1]))
    return Code(paths, n - 1)


# ---------------------------------------------------------------- predictors


class Predictors:
    """Six contexts over one code: where their slots are, and mixing over them.

    A context is (slots of a place, value of each symbol): a hashed one has 1 << bits
    slots; an exact one has a slot for each value and place.
    """

    GATES = 64

    def __init__(self, code: Code, sizes: list[int], exact: list[bool], gate: tuple[int, int, int]) -> None:
        self.code, self.sizes, self.exact, self.gate_by = code, sizes, exact, gate
        self.tables: list[np.ndarray] = [np.zeros(s, np.uint8) for s in sizes]
        self.weights = self.start_weights()

    def start_weights(self) -> np.ndarray:
        """(gates, contexts and a constant)"""
        return np.concatenate([np.full((self.GATES, len(self.sizes)), 0.3), np.zeros((self.GATES, 1))], axis=1)

    def slots(self, contexts: list[np.ndarray], symbols: np.ndarray) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
        """(slots by context, bits, bits of each symbol)"""
        n, at = self.code.bits(symbols)
        place, key = self.code.place[at], self.code.key[at]
        return [self.slots_of(i, c, n, place, key) for i, c in enumerate(contexts)], self.code.turn[at], n

    def slots_of(self, i: int, context: np.ndarray, n: np.ndarray, place: np.ndarray, key: np.ndarray) -> np.ndarray:
        if self.exact[i]:
            return np.repeat(context.astype(np.int64) * self.code.places, n) + place
        own = np.repeat(context & U32(self.sizes[i] - 1), n)
        own ^= key & U32(self.sizes[i] - 1)
        return own.astype(np.int64)

    def features(self, contexts: list[np.ndarray], symbols: np.ndarray, less: bool = False) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
        """(stretched probabilities by context, gates, bits, bits of each symbol); with less, each bit's own count left out, in whole numbers."""
        slots, turns, n = self.slots(contexts, symbols)
        states = [np.take(t, s) for t, s in zip(self.tables, slots, strict=True)]
        x_of, evidence_of = (X_LESS, EVIDENCE_LESS) if less else (X_FLOAT, EVIDENCE_OF)
        if less:
            flat = turns.astype(np.int16) << 8
            states = [flat + s for s in states]
        a, b, c = (np.take(evidence_of, states[i]) for i in self.gate_by)
        return [np.take(x_of, s) for s in states], (a << 4) | (b << 2) | c, turns, n

    def mixed(self, xs: list[np.ndarray], gates: np.ndarray) -> np.ndarray:
        out = np.take(self.weights32[-1] * np.float32(SCALE), gates)
        for w, x in zip(self.weights32, xs, strict=False):
            part = np.take(w, gates)
            part *= x
            out += part
        return out

    @property
    def weights32(self) -> np.ndarray:
        if getattr(self, "_weights32", None) is None:
            self._weights32 = np.ascontiguousarray(self.weights.T.astype(np.float32))
        return self._weights32

    def set_weights(self, weights: np.ndarray) -> None:
        self.weights, self._weights32 = weights, None

    def learned(self, sums: np.ndarray) -> np.ndarray:
        """Weights a step further, from the sums of `steps`: first and second derivatives of each gate."""
        k = len(self.sizes) + 1
        weights = self.weights.copy()
        for g in range(self.GATES):
            first, second = sums[g, :k] / (1024 * SCALE), sums[g, k:].reshape(k, k) / (256 * SCALE * SCALE)
            weights[g] += np.linalg.solve(second + np.eye(k) * 100.0, first)
        return weights

    def steps(self, contexts: list[np.ndarray], symbols: np.ndarray, places: np.ndarray, sums: np.ndarray) -> None:
        """Add derivatives over all bits of some symbols to sums (gates, k + k * k); whole numbers, so neither their order nor the symbols' places matter."""
        for at in range(0, len(symbols), GROUP):
            part = slice(at, at + GROUP)
            self._add_steps([c[part] for c in contexts], symbols[part], sums)

    def _add_steps(self, contexts: list[np.ndarray], symbols: np.ndarray, sums: np.ndarray) -> None:
        xs, gates, turns, _ = self.features(contexts, symbols, less=True)
        level = level_of(self.mixed(xs, gates))
        order = np.argsort(gates, kind="stable")
        cuts = np.searchsorted(gates[order], np.arange(self.GATES + 1))
        errors = ERROR_OF.ravel()[turns.astype(np.int64) * len(P_OF) + level].astype(np.float64)[order]
        spread = SPREAD_OF[level][order]
        x = np.empty((len(xs) + 1, len(order)))
        for row, v in zip(x, xs, strict=False):
            row[:] = v[order]
        x[-1] = SCALE
        k = len(x)
        for g in np.flatnonzero(np.diff(cuts)):
            part = x[:, cuts[g] : cuts[g + 1]]
            sums[g, :k] += part @ errors[cuts[g] : cuts[g + 1]]
            sums[g, k:] += ((part * spread[cuts[g] : cuts[g + 1]]) @ part.T).ravel()

    def costs(self, contexts: list[np.ndarray], symbols: np.ndarray) -> np.ndarray:
        """Cost of each symbol, without refinement."""
        xs, gates, turns, n = self.features(contexts, symbols)
        cost = COST_OF.ravel()[turns.astype(np.int64) * len(P_OF) + level_of(self.mixed(xs, gates))]
        return np.add.reduceat(cost, np.cumsum(n) - n) if len(cost) else np.zeros(len(symbols), np.int64)


class Counts:
    """Zeros and ones of all slots, gathered some bits at a time."""

    def __init__(self, predictors: Predictors) -> None:
        self.predictors, self.tables = predictors, [np.zeros(2 * s, np.int32) for s in predictors.sizes]

    def add(self, contexts: list[np.ndarray], symbols: np.ndarray) -> None:
        code = self.predictors.code
        n, at = code.bits(symbols)
        place, key, turns = code.place[at], code.key[at], code.turn[at]
        del at
        for i, (table, context) in enumerate(zip(self.tables, contexts, strict=True)):
            slots = self.predictors.slots_of(i, context, n, place, key)
            slots <<= 1
            slots |= turns
            np.add(table, np.bincount(slots, minlength=len(table)), out=table, casting="unsafe")

    def packed(self) -> Iterator[pa.RecordBatch]:
        """(table, chunk, counts) of chunks that hold any, in as few bytes a count as they need."""
        for i, table in enumerate(self.tables):
            for chunk in range(0, len(table), 2 * CHUNK):
                part = table[chunk : chunk + 2 * CHUNK]
                most = int(part.max(initial=0))
                if most:
                    kind = np.uint8 if most < 1 << 8 else np.uint16 if most < 1 << 16 else np.int32
                    yield pa.RecordBatch.from_pydict({"i": pa.array([i], pa.int32()), "chunk": pa.array([chunk // (2 * CHUNK)], pa.int32()), "kind": [np.dtype(kind).str], "counts": pa.array([part.astype(kind).tobytes()], pa.binary())})


def gathered_states(partial: DataFrame, predictors: Predictors) -> None:
    """Sum partial counts and set the predictors' tables to their states, which have a fixed size."""

    def merge(frame):
        total = np.sum([np.frombuffer(c, k).astype(np.int64) for k, c in zip(frame["kind"], frame["counts"], strict=True)], axis=0)
        return total

    def once(frame):
        return frame.iloc[:1].assign(kind="<i8", counts=[merge(frame).tobytes()])

    def states(frame):
        total = merge(frame).reshape(-1, 2)
        return frame.iloc[:1][["i", "chunk"]].assign(states=[state_of(total[:, 0], total[:, 1]).tobytes()])

    salted = partial.withColumn("salt", F.spark_partition_id() % 32)
    part = salted.groupBy("i", "chunk", "salt").applyInPandas(once, "i int, chunk int, kind string, counts binary, salt int") if partial.rdd.getNumPartitions() > 64 else salted
    whole = part.groupBy("i", "chunk").applyInPandas(states, "i int, chunk int, states binary")
    for i, chunk, found in whole.toLocalIterator():
        found = np.frombuffer(found, np.uint8)
        predictors.tables[i][chunk * CHUNK : chunk * CHUNK + len(found)] = found


def gathered_weights(partial: DataFrame, predictors: Predictors) -> None:
    k = len(predictors.sizes) + 1
    sums = np.zeros((predictors.GATES, k + k * k))
    for row, col, v in partial.groupBy("row", "col").agg(F.sum("v")).collect():
        sums[row, col] = v
    predictors.set_weights(predictors.learned(sums))


def _sums(predictors: Predictors) -> np.ndarray:
    k = len(predictors.sizes) + 1
    return np.zeros((predictors.GATES, k + k * k))


def _packed_sums(sums: np.ndarray) -> pa.RecordBatch:
    row, col = np.nonzero(sums)
    return pa.RecordBatch.from_pydict({"row": pa.array(row, pa.int32()), "col": pa.array(col, pa.int32()), "v": pa.array(sums[row, col])})


def _few_tasks(df: DataFrame) -> DataFrame:
    """As many tasks as cores, or one for every 64 partitions: each sends a table of fixed size."""
    return df.coalesce(max(1, df.sparkSession.sparkContext.defaultParallelism, df.rdd.getNumPartitions() // 64))


# ---------------------------------------------------------------- letters of new words


def spelling_predictors(counts: np.ndarray) -> Predictors:
    """Contexts: the last letter, two, three, four, six, and the word's beginning; letters have codes by their counts."""
    return Predictors(huffman([int(c) + 1 for c in counts]), [1 << LETTER_BITS] * 6, [False] * 6, (5, 3, 2))


def letter_contexts(letters: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
    """Contexts of letters, at: their places in their words; what lies before a word is nothing."""
    out, h = [], np.full(len(letters), 1, U32)
    shifted = letters.astype(U32)
    prefix = None
    for k in range(1, PREFIX + 1):
        shifted = np.concatenate([np.zeros(1, U32), shifted[:-1]])
        h = scrambled(h * U32(0x01000193) + np.where(at >= k, shifted + U32(1), U32(0)) + U32(k))
        if k in (1, 2, 3, 4, 6):
            out.append(h)
        prefix = h
    # within the first letters of a word the last PREFIX letters and the place are its whole beginning
    return [*out, scrambled(prefix + np.minimum(at, PREFIX).astype(U32) * U32(0x9E3779B1))]


def spelled(words: list[bytes]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(letters, places, words they belong to, whether they count) in pieces of about LETTERS; each word ends in a space, and pieces of long words repeat OVERLAP letters that don't count."""
    held: list[tuple[bytes, int, int, int]] = []
    size = 0

    def made():
        letters = np.frombuffer(b"".join(x[0] for x in held), np.uint8)
        sizes = np.array([len(x[0]) for x in held])
        within = np.arange(len(letters)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        first, word, skipped = (np.repeat(np.array([x[i] for x in held]), sizes) for i in (1, 2, 3))
        return letters, within + first, word, within >= skipped

    for i, w in enumerate(words):
        w = w + b" "
        for start in range(0, len(w), LETTERS):
            before = min(start, OVERLAP)
            held.append((w[start - before : start + LETTERS], start - before, i, before))
            size += len(held[-1][0])
            if size >= LETTERS:
                yield made()
                held, size = [], 0
    if held:
        yield made()


def spelling_cost(words: list[bytes], predictors: Predictors) -> np.ndarray:
    out = np.zeros(len(words), np.int64)
    for letters, at, word, own in spelled(words):
        costs = predictors.costs(letter_contexts(letters, at), letters)
        np.add.at(out, word[own], costs[own])
    return out


def learn_spelling(words: DataFrame) -> Predictors:
    """Counts, then weights, from the letters of words (word)."""

    def letters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(256, np.int64)
        for batch in batches:
            data = b" ".join([*batch.column(0).to_pylist(), b""])
            total += np.bincount(np.frombuffer(data, np.uint8), minlength=256)
        yield pa.RecordBatch.from_pydict({"letter": pa.array(np.arange(256), pa.int32()), "n": pa.array(total)})

    found = np.zeros(256, np.int64)
    for letter, n in words.mapInArrow(letters, "letter int, n long").groupBy("letter").agg(F.sum("n")).collect():
        found[letter] = n
    model, few = spelling_predictors(found), _few_tasks(words)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, held, n = Counts(model), [], 0

        def flush():
            letters, at = (np.concatenate([x[i] for x in held]) for i in (0, 1))
            counts.add([np.concatenate([x[2][k] for x in held]) for k in range(6)], letters)
            return at

        for batch in batches:
            for letters, at, _, own in spelled(batch.column(0).to_pylist()):
                held.append((letters[own], at[own], [c[own] for c in letter_contexts(letters, at)]))
                n += 5 * len(held[-1][0])
                if n > COUNT_BITS:
                    flush()
                    held, n = [], 0
        if held:
            flush()
        yield from counts.packed()

    gathered_states(few.mapInArrow(count, "i int, chunk int, kind string, counts binary"), model)
    shared = words.sparkSession.sparkContext.broadcast(model)

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = _sums(shared.value)
        for batch in batches:
            for letters, at, _, own in spelled(batch.column(0).to_pylist()):
                shared.value.steps([c[own] for c in letter_contexts(letters, at)], letters[own].astype(np.int64), at[own], sums)
        yield _packed_sums(sums)

    gathered_weights(words.mapInArrow(step, "row int, col int, v double"), model)
    shared.unpersist()
    return model


# ---------------------------------------------------------------- words of texts


def vocabulary(docs: DataFrame) -> DataFrame:
    """(word, c): every word of the training texts, the end among them, with its count."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()

        def flush() -> pa.RecordBatch:
            made = pa.RecordBatch.from_pydict({"word": pa.array(list(held), pa.binary()), "n": pa.array(list(held.values()), pa.int64())})
            held.clear()
            return made

        for batch in batches:
            for text in batch.column(0).cast(pa.binary()):
                held.update(tokens(text.as_py()))
                if len(held) > HELD_WORDS:
                    yield flush()
        if held:
            yield flush()

    return docs.where(~is_held_out()).select("text").mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("c"))


class Head:
    """The commonest words: their numbers (0 is the escape) and counts."""

    def __init__(self, words: list[bytes], counts: list[int], total: int) -> None:
        self.words, self.counts, self.total = words, counts, total
        self.tail = total - sum(counts)

    @property
    def places(self) -> dict[bytes, int]:
        if not hasattr(self, "_places"):
            self._places = {w: i + 1 for i, w in enumerate(self.words)}
        return self._places

    def code(self) -> Code:
        return huffman([self.tail + 1, *[c + 1 for c in self.counts]])


def word_predictors(head: Head) -> Predictors:
    """Contexts: none, the class, the last word, two, three, and the one before the last."""
    code = head.code()
    return Predictors(code, [code.places, CLASSES * code.places, *[1 << b for b in WORD_BITS]], [True, True, *[False] * 4], (4, 3, 2))


def word_contexts(ids: np.ndarray, at: np.ndarray, classes: np.ndarray) -> list[np.ndarray]:
    """Contexts of words, at: their places in their texts; ids, at and classes as long as the words."""
    before, h, out = ids.astype(U32), np.full(len(ids), 1, U32), []
    for k in (1, 2, 3):
        before = np.concatenate([np.zeros(1, U32), before[:-1]])
        own = np.where(at >= k, before + U32(1), U32(0))
        h = scrambled(h * U32(0x01000193) + own + U32(k << 20))
        out.append(h)
        if k == 2:
            skip = scrambled(own * U32(0x9E3779B1) + U32(77))
    return [np.zeros(len(ids), U32), classes.astype(U32), *out, skip]


def class_of(ids: np.ndarray) -> int:
    """The class of a text: a hash of its commonest head word, the least among equals."""
    found, n = np.unique(ids[(ids != ESCAPE)], return_counts=True)
    return int(scrambled(np.array([found[np.argmax(n)] if len(found) else 0], U32))[0] % CLASSES)


ENCODED = "row_id long, doc_id long, held boolean, k int, ids array<int>, n_tokens long, n_known long, logs double, n_bytes long, h array<long>, cnt array<long>, spelt array<long>"


def encoded(docs: DataFrame, head: Head, spelling: Predictors) -> DataFrame:
    """A row for each text: its words' numbers, and of its words below the head the hashes, counts and, in held-out texts, spelling costs."""
    shared = docs.sparkSession.sparkContext.broadcast((head, spelling))
    names = [f.split()[0] for f in ENCODED.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head, spelling = shared.value
        get, digest = head.places.get, xxhash.xxh64_intdigest
        known = np.log10(np.array([0, *head.counts], np.float64) + 1)

        def lists(values: np.ndarray, sizes: list[int], kind: pa.DataType) -> pa.ListArray:
            return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(values, kind))

        for batch in batches:
            step = max(1, int(batch.num_rows * min(1.0, (4 << 20) / max(1, batch.nbytes))))
            for lo in range(0, batch.num_rows, step):
                part = batch.slice(lo, step)
                held = part.column(3).to_pylist()
                ids, rare, times, sizes, sums, size_of = [], [], [], [], [], []
                for text in part.column(2).cast(pa.binary()):
                    data = text.as_py() or b""
                    words = tokens(data)
                    own = np.array([get(w, 0) for w in words], np.int32)
                    counted = Counter([words[i] for i in np.flatnonzero(own == ESCAPE)])
                    ids.append(own)
                    rare += counted
                    times += counted.values()
                    sizes.append(len(counted))
                    sums.append((class_of(own), len(own), np.count_nonzero(own), known[own].sum()))
                    size_of.append(len(data))
                out = np.repeat(np.array(held, bool), sizes)
                new = list(dict.fromkeys(w for w, x in zip(rare, out.tolist(), strict=True) if x))
                price = dict(zip(new, spelling_cost(new, spelling).tolist(), strict=True)) if new else {}
                spelt = np.array([price[w] if x else 0 for w, x in zip(rare, out.tolist(), strict=True)], np.int64)
                k, n, n_known, logs = zip(*sums, strict=True)
                yield pa.RecordBatch.from_arrays([
                    part.column(0), part.column(1), part.column(3), pa.array(k, pa.int32()), lists(np.concatenate(ids), list(map(len, ids)), pa.int32()),
                    pa.array(n, pa.int64()), pa.array(n_known, pa.int64()), pa.array(logs, pa.float64()), pa.array(size_of, pa.int64()),
                    lists(np.array([digest(w) for w in rare], np.uint64).view(np.int64), sizes, pa.int64()), lists(np.array(times, np.int64), sizes, pa.int64()), lists(spelt, sizes, pa.int64()),
                ], names=names)

    chosen = with_row_id(docs, "doc_id", "text").select("row_id", F.col("doc_id").cast("long").alias("doc_id"), "text", is_held_out().alias("held"))
    return chosen.mapInArrow(run, ENCODED)


def texts_of(batch: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]]:
    """(first row, rows, ids, lengths, classes) of parts of a batch (ids, k) of about SLICE_TOKENS words, one text at least."""
    lengths = batch.column(0).value_lengths().to_numpy()
    ids, classes = batch.column(0).flatten().to_numpy(), batch.column(1).to_numpy()
    ends = np.cumsum(lengths)
    lo = 0
    while lo < len(lengths):
        begin = ends[lo] - lengths[lo]
        hi = max(lo + 1, int(np.searchsorted(ends, begin + SLICE_TOKENS, side="right")))
        yield lo, hi - lo, ids[begin : ends[hi - 1]], lengths[lo:hi], classes[lo:hi]
        lo = hi


def places_in(lengths: np.ndarray) -> np.ndarray:
    return np.arange(int(lengths.sum())) - np.repeat(np.cumsum(lengths) - lengths, lengths)


def learn_words(texts: DataFrame, head: Head, passes: int = 2) -> Predictors:
    """Counts, then weights, from training texts (ids, k)."""
    model = word_predictors(head)
    shared_head = texts.sparkSession.sparkContext.broadcast(head)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = word_predictors(shared_head.value)
        counts, held, n = Counts(own), [], 0

        def flush() -> None:
            counts.add([np.concatenate([x[1][k] for x in held]) for k in range(6)], np.concatenate([x[0] for x in held]))

        for batch in batches:
            for _, _, ids, lengths, classes in texts_of(batch):
                contexts = word_contexts(ids, places_in(lengths), np.repeat(classes, lengths))
                for at in range(0, len(ids), SLICE_TOKENS):
                    part = slice(at, at + SLICE_TOKENS)
                    held.append((ids[part], [c[part] for c in contexts]))
                    n += int(own.code.length[ids[part]].sum())
                    if n > COUNT_BITS:
                        flush()
                        held, n = [], 0
        if held:
            flush()
        yield from counts.packed()

    gathered_states(_few_tasks(texts).mapInArrow(count, "i int, chunk int, kind string, counts binary"), model)
    for _ in range(passes):
        shared = texts.sparkSession.sparkContext.broadcast(model)

        def step(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            sums = _sums(shared.value)
            for batch in batches:
                for _, _, ids, lengths, classes in texts_of(batch):
                    places = places_in(lengths)
                    contexts = word_contexts(ids, places, np.repeat(classes, lengths))
                    for at in range(0, len(ids), LEARNT):
                        part = slice(at, at + LEARNT)
                        shared.value.steps([c[part] for c in contexts], ids[part], places[part], sums)
            yield _packed_sums(sums)

        gathered_weights(texts.mapInArrow(step, "row int, col int, v double"), model)
        shared.unpersist()
    return model


def block_of(at: np.ndarray) -> np.ndarray:
    """The block of each place in a text."""
    if not len(at):
        return at
    ends, size = [FIRST_BLOCK], FIRST_BLOCK
    while ends[-1] <= at.max():
        size = min(MOST_BLOCK, 2 * size)
        ends.append(ends[-1] + size)
    return np.searchsorted(ends, at, side="right")


def text_costs(ids: np.ndarray, lengths: np.ndarray, classes: np.ndarray, model: Predictors, refine: bool = True) -> np.ndarray:
    """Cost of each text: its bits in order, the gated weights refined for the text after each of its blocks.

    A text's refinement adds to the weight of each context what its errors so far ask for,
    against STEADY and the bits it has seen. Blocks with one number of different texts are
    taken together.
    """
    n_texts, k = len(lengths), len(model.sizes)
    at = places_in(lengths)
    contexts = word_contexts(ids, at, np.repeat(classes, lengths))
    block = block_of(at)
    order = np.argsort(block, kind="stable")
    block, text = block[order], np.repeat(np.arange(n_texts), lengths)[order]
    ids, contexts = ids[order], [c[order] for c in contexts]
    cuts = np.flatnonzero(np.diff(block)) + 1
    cuts = np.concatenate([[0], cuts, [len(ids)]])
    added, seen = np.zeros((k, n_texts), np.float32), np.zeros(n_texts)
    out = np.zeros(n_texts, np.int64)
    i = 0
    while i < len(cuts) - 1:
        j = max(i + 1, int(np.searchsorted(cuts, cuts[i] + GROUP, side="right")) - 1)
        lo, hi = cuts[i], cuts[j]
        xs, gates, turns, n = model.features([c[lo:hi] for c in contexts], ids[lo:hi])
        mixed, base = model.mixed(xs, gates), turns.astype(np.int64) * len(P_OF)
        ends = np.concatenate([[0], np.cumsum(n)])
        for b in range(i, j):
            own = text[cuts[b] : cuts[b + 1]]
            first = np.concatenate([[0], np.flatnonzero(np.diff(own)) + 1])
            docs = own[first]
            starts = ends[cuts[b] - lo + first]
            stop = ends[cuts[b + 1] - lo]
            bits = np.diff(np.append(starts, stop))
            if not stop - starts[0]:
                continue
            part = slice(starts[0], stop)
            m = mixed[part]
            if b and refine:
                for w, x in zip(added, xs, strict=True):
                    m = m + np.repeat(w[docs], bits) * x[part]
            level = base[part] + level_of(m)
            at_seg = starts - starts[0]
            # texts without bits in this block would make reduceat repeat a neighbour's
            has = bits > 0
            out[docs[has]] += np.add.reduceat(np.take(COST_OF.ravel(), level), at_seg[has])
            if refine and b + 1 < len(cuts) - 1:
                errors = np.take(ERROR_OF.ravel(), level).astype(np.float64)
                seen[docs] += bits
                rate = 1 / (1024 * SCALE * (STEADY + seen[docs[has]]))
                for w, x in zip(added, xs, strict=True):
                    w[docs[has]] += (np.add.reduceat(errors * x[part], at_seg[has]) * rate).astype(np.float32)  # whole numbers, so in any order
        i = j
    return out


def class_costs(counts: dict[int, int]) -> np.ndarray:
    n = np.array([counts.get(i, 0) for i in range(CLASSES)], np.float64) + 1
    return np.rint(-np.log2(n / n.sum()) * COST).astype(np.int64)


def scores(docs: DataFrame) -> DataFrame:
    """One row for each row of docs: base unigram score and the model's score, log10, and bits for each byte of text."""
    spark = docs.sparkSession
    words = materialise(vocabulary(docs), "vocabulary")
    v, n, once = words.agg(F.count(F.lit(1)), F.sum("c"), F.sum((F.col("c") == 1).cast("long"))).first()
    n = n or 0
    top = words.where(F.col("c") >= HEAD_LEAST).orderBy(F.desc("c"), "word").limit(HEAD).collect()
    head = Head([bytes(r[0]) for r in top], [r[1] for r in top], n)
    least = (top[-1][1], bytes(top[-1][0])) if top else (1 << 62, b"")
    below = words.where((F.col("c") < least[0]) | ((F.col("c") == least[0]) & (F.col("word") > F.lit(bytearray(least[1])))))
    del top
    spelling = learn_spelling(below.select("word"))
    texts = materialise(encoded(docs, head, spelling), "encoded-texts")
    classes = class_costs(dict(texts.where("NOT held").groupBy("k").count().collect()))
    model = learn_words(texts.where("NOT held").select("ids", "k"), head)
    shared = spark.sparkContext.broadcast((model, classes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, classes = shared.value
        for batch in batches:
            if not batch.num_rows:
                continue
            ids_and_k = pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["ids", "k"])
            cost = np.concatenate([text_costs(ids, lengths, k, model) + classes[k] for _, _, ids, lengths, k in texts_of(ids_and_k)])
            yield pa.RecordBatch.from_arrays([*batch.columns[2:], pa.array(cost)], names=[*batch.schema.names[2:], "cost"])

    kept = ["row_id", "doc_id", "n_tokens", "n_known", "logs", "n_bytes"]
    priced = texts.select("ids", "k", *kept).mapInArrow(run, "row_id long, doc_id long, n_tokens long, n_known long, logs double, n_bytes long, cost long")

    tail_words = float(max(head.tail, 1))
    new_share = min(max((once or 0) / tail_words, 1e-6), 0.999) if n else 1.0
    seen = F.round(-F.log2(F.col("c") / tail_words * max(1 - new_share, 1e-9)) * COST).cast("long")
    fresh = F.col("spelt") + round(-np.log2(new_share) * COST)
    counts = below.select("word", "c").mapInArrow(_hashed, "h long, c long")
    each = texts.select("row_id", F.inline(F.arrays_zip("h", "cnt", "spelt")))
    looked = each.join(counts, "h", "left")
    known = F.coalesce("c", F.lit(0))
    tail = looked.select("row_id", F.when(known > 0, F.col("cnt")).otherwise(0).alias("t_known"), (F.col("cnt") * F.log10(known + 1)).alias("t_logs"), (F.col("cnt") * F.when(known > 0, seen).otherwise(fresh)).alias("t_cost"))
    sums = tail.groupBy("row_id").agg(*[F.sum(c).alias(c) for c in ("t_known", "t_logs", "t_cost")])
    zero = lambda c: F.coalesce(c, F.lit(0))
    bits = (F.col("cost") + zero("t_cost")) / COST
    whole = priced.join(sums, "row_id", "left")
    return whole.select(
        "doc_id", is_held_out().alias("held_out"), "n_tokens", (F.col("n_known") + zero("t_known")).alias("n_known"), F.lit(n).cast("long").alias("train_tokens"),
        (F.col("logs") + zero("t_logs") - F.col("n_tokens") * float(np.log10(n + v + 1))).alias("base_score"), (-bits * float(np.log10(2))).alias("score"),
        F.when(F.col("n_bytes") > 0, bits / F.col("n_bytes")).alias("bits_per_byte"),
    )


def _hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        h = np.array([xxhash.xxh64_intdigest(w) for w in batch.column(0).to_pylist()], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(h), batch.column(1)], names=["h", "c"])


def query(spark, sf_dir: str) -> DataFrame:
    return scores(documents(spark, sf_dir))
