import random

import pytest

pytest.importorskip("relmend.llm")

DOCS = "doc_id long, text string, lang string, source string, n_chars long, extra string"


@pytest.fixture
def docs(spark):
    """Rows with nulls anywhere, empty and long texts, ties, repeats and a further column."""

    def make(rows):
        return spark.createDataFrame([(*r, *[None] * (6 - len(r))) for r in rows], DOCS)

    return make


@pytest.fixture(scope="session")
def words():
    def make(n, seed, vocabulary=400):
        rnd = random.Random(seed)
        return [f"w{rnd.randrange(vocabulary)}" for _ in range(n)]

    return make


@pytest.fixture
def odd_rows(words):
    long = " ".join(words(30_000, 1))
    return [(1, None), (2, ""), (3, " \n\t "), (4, "one"), (5, long, "en", "a"), (6, long, None, None), (7, "!!! ... 123"), (None, "no id here at all friends", "en", "b"), (4, "one"), (8, "é ü " * 5, "fr", None)]
