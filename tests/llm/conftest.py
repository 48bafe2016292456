import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make_docs(spark):
    def make(rows, schema=SCHEMA):
        return spark.createDataFrame([(i, t, "en", "s", len(t) if t is not None else None) for i, t in rows], schema).repartition(3)

    return make


@pytest.fixture(scope="session")
def words():
    rng = random.Random(3)
    return ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 7))) for _ in range(400)]


@pytest.fixture(scope="session")
def edge_rows(words):
    """Null, empty and white texts, repeated rows, a null id, a very long text, copies."""
    rng = random.Random(5)
    base = " ".join(rng.choices(words, k=60))
    return [(1, None), (2, ""), (3, " \t\n "), (4, base), (5, base), (5, base), (None, base), (6, "one"), (7, " ".join(rng.choices(words, k=20_000))), (8, "x" * 50_000)]
