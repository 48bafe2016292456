"""The corpus pipeline against a brute-force version, stage by stage."""

import random

import pytest

import corpus_pipeline
from hitcurve import storage
from hitcurve.llm import bpe, secrets, simhash, substring_dedup

from .test_operators import brute_rules, components


def backwards(text):
    return " ".join(text.split()[::-1])


@pytest.fixture(scope="module")
def corpus(spark, make_docs, words, tmp_path_factory):
    rng = random.Random(21)
    texts = [" ".join(rng.choices(words, k=rng.randint(15, 80))) for _ in range(30)]
    item = " ".join(rng.choices(words, k=25))
    rows = list(enumerate(texts)) + [(40, texts[3]), (41, texts[4]), (40, texts[3]), (50, "few"), (51, None), (52, "a b c d e " * 9), (60, backwards(texts[7]) + " " + item), (61, backwards(texts[8]) + ' token = "abcdef0123456789abcd"')]
    path = str(tmp_path_factory.mktemp("sf"))
    make_docs(rows).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path, rows, item


def first_of_similar(rows):
    """Smallest doc_id of each component of texts with five-word similarity of 0.8 or more, of those that have words."""
    grams = {}
    for i, t in rows:
        w = (t or "").lower().split()
        if i is not None and w:
            grams[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))}
    alike = [(a, b) for a in grams for b in grams if a < b and 5 * len(grams[a] & grams[b]) >= 4 * len(grams[a] | grams[b])]
    return set(components(alike, list(grams)).values())


def test_stages_against_brute_force(spark, corpus):
    path, rows, item = corpus
    docs = spark.read.parquet(f"{path}/documents.parquet")
    columns = docs.columns
    stage = dict(corpus_pipeline.STAGES)

    kept = stage["quality_rules"](spark, docs, path)
    assert kept.columns == columns
    fine = [(i, t) for i, t in rows if brute_rules(t)[0] >= 10 and 100 * brute_rules(t)[4] <= 20 * brute_rules(t)[0]]
    assert sorted((r["doc_id"], r["text"]) for r in kept.collect()) == sorted(fine)

    single = stage["simhash"](spark, kept, path)
    least = first_of_similar(fine)
    assert sorted(r["doc_id"] for r in single.collect()) == sorted(least)
    assert single.columns == columns

    clean = stage["decontamination"](spark, single, path)
    assert sorted(r["doc_id"] for r in clean.collect()) == sorted(least - {60})

    masked = stage["secrets"](spark, clean, path)
    found = {r["doc_id"]: r for r in masked.collect()}
    assert "abcdef0123456789abcd" not in found[61]["text"] and "[redacted]" in found[61]["text"]
    assert all(r["n_chars"] == len(r["text"]) for r in found.values())
    texts = {r["doc_id"]: r["text"] for r in clean.collect()}
    assert all(found[i]["text"] == secrets.redacted(t, {}, "[redacted]") for i, t in texts.items())

    final = {r["doc_id"]: r for r in stage["bpe"](spark, masked, path).collect()}
    encoder = bpe.Encoder(bpe.load_vocabulary(bpe.default_vocabulary()))
    assert {i: r["n_tokens"] for i, r in final.items()} == {i: len(encoder.encode(r["text"])) for i, r in found.items()}


def test_run_equals_the_stages(spark, corpus):
    path, _, _ = corpus
    docs = spark.read.parquet(f"{path}/documents.parquet")
    for _, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, path)
    assert sorted(map(tuple, corpus_pipeline.run(spark, path).collect())) == sorted(map(tuple, docs.collect()))


def test_stages_on_empty_documents(spark, corpus):
    path, _, _ = corpus
    docs = spark.read.parquet(f"{path}/documents.parquet").limit(0)
    for _, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, path)
    assert docs.count() == 0


def test_edited_copies_go(spark, make_docs, words):
    rng = random.Random(17)
    rows = []
    for i in range(12):
        w = rng.choices(words, k=200)
        rows.append((i, " ".join(w)))
        for j in range(1, 1 + (12 if i == 0 else 3)):  # 1 to 12 words changed: similarity of about 0.95 to 0.55
            v = list(w)
            for at in range(5, 5 + 15 * j, 15):
                v[at] = f"other{j}"
            rows.append((100 * j + i, " ".join(v)))
    rows += [(5000, rows[7][1]), (5001, None), (5002, ""), (5003, ""), (5004, "one two"), (5005, "One two"), (None, rows[3][1])]
    want = first_of_similar(rows) | {5001, 5002, 5003}
    stage = dict(corpus_pipeline.STAGES)["simhash"]
    docs = make_docs(rows).selectExpr("*", "1 AS text_key", "2 AS doc_key", "3 AS row_in_key", "4 AS th")
    found = stage(spark, docs, "")
    assert found.columns == docs.columns
    assert sorted(r["doc_id"] for r in found.collect()) == sorted(want)
    assert len(want) < 30 and {1200, 5001, 5002, 5003} <= want


def test_every_pair_of_the_similarity_is_found(spark, make_docs):
    rng = random.Random(8)
    word = lambda: "".join(rng.choices("abcdefghij", k=8))
    common = [word() for _ in range(40)]
    rows = []
    for i in range(60):
        # two words of a hundred in other places: 90 shingles of 110 are shared; a passage that all have
        own = [word() for _ in range(64)]
        text = own[:30] + common + own[30:]
        other = list(text)
        for at in (8, 20 + 64 * (i % 2)):
            other[at] = word()
        rows += [(2 * i, " ".join(text)), (2 * i + 1, " ".join(other))]
    rows += [(200 + i, " ".join(common + [word() for _ in range(i)])) for i in range(15)]
    kept = sorted(r["doc_id"] for r in simhash.one_of_each(make_docs(rows)).collect())
    assert kept == sorted(first_of_similar(rows))


def test_texts_reach_python_in_batches_of_bytes(spark, corpus):
    import pyarrow as pa

    path, _, _ = corpus
    before = spark.conf.get(storage.BATCH_BYTES, None)

    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_pydict({"n": [batch.num_rows], "size": [batch.nbytes]})

    try:
        spark.conf.unset(storage.BATCH_BYTES)
        corpus_pipeline.STAGES[0][1](spark, spark.read.parquet(f"{path}/documents.parquet"), path)
        long = spark.range(0, 3000, 1, 1).selectExpr("repeat('word ', 2000) AS text")
        found = long.mapInArrow(sizes, "n long, size long").collect()
        assert sum(r["n"] for r in found) == 3000 and max(r["size"] for r in found) < 5 << 20
        spark.conf.set(storage.BATCH_BYTES, "9m")
        storage.bounded_batches(spark)
        assert spark.conf.get(storage.BATCH_BYTES) == "9m"
    finally:
        spark.conf.unset(storage.BATCH_BYTES)
        if before is not None:
            spark.conf.set(storage.BATCH_BYTES, before)


def test_kept_words_are_bounded_and_others_hashed_alike():
    few, many, texts = substring_dedup.WordHashes(2), substring_dedup.WordHashes(), [b"a b c d e f g", b"c d e f g h a"]
    assert all((simhash.shingles(t, few) == simhash.shingles(t, many)).all() for t in texts)
    assert len(few) == 2 and len(many) == 8
