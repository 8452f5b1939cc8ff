import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="session")
def corpus(spark):
    """A small table of documents with columns that operators use inside, and with the given texts."""

    def make(texts, first=0):
        rows = [(first + i, t, "en", "s", None if t is None else len(t), "x", 1, 2.0) for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, SCHEMA + ", _text string, _n int, score double").repartition(3)

    return make


EDGES = [None, "", " ", "a", "a", None, "x" * 30_000, "word " * 5_000, "é" * 10, "\n\n", "tab\tand\x0bfeed", "Σίσυφος <|endoftext|> end"]


@pytest.fixture(scope="session")
def edges():
    return EDGES
