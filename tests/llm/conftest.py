import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make_docs(spark):
    def make(texts, lang="en", first=0):
        return spark.createDataFrame([(first + i, t, lang, "s", None if t is None else len(t)) for i, t in enumerate(texts)], SCHEMA)

    return make


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls everywhere, empty and long texts, ties, repeated rows, a clashing extra column."""
    long = " ".join(f"w{i % 977}" for i in range(30_000))
    rows = [(1, None, None, None, None, "x"), (2, "", "en", "s", 0, None), (3, "a b", "en", "s", 3, "y"), (3, "a b", "en", "s", 3, "y"), (None, "a b", "fr", None, 3, "z"), (5, long, "de", "s", len(long), ""), (6, " \n\t ", "en", "s", 4, "q"), (7, "Ünï € 中文  \x85 \x00", None, "s", 9, "q")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, _text string")


@pytest.fixture(scope="session")
def empty_docs(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture
def prose():
    def make(seed, n):
        r = random.Random(seed)
        return " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(1, 5))) for _ in range(n))

    return make
