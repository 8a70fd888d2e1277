import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empty and very long texts, repeated rows, ties, and a column whose name clashes."""
    long = " ".join(f"w{i % 977}" for i in range(40_000))
    rows = [
        (1, "the quick brown fox jumps over the lazy dog and the cat", "a"),
        (2, "", "b"),
        (3, None, "c"),
        (4, long, "d"),
        (5, "   \n\t ", "e"),
        (6, "the quick brown fox jumps over the lazy dog and the cat", "f"),
        (6, "the quick brown fox jumps over the lazy dog and the cat", "f"),
        (7, "x", None),
        (None, "a row without an id", "g"),
        (8, "ünïcödé 中文 İ '’s\r\n end", "h"),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, key string")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.limit(0)
