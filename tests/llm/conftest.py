import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, and extra columns."""
    long = " ".join(f"word{i % 977}x{i}" for i in range(30_000))
    rows = [(0, "", "en", "s", 0), (1, None, None, None, None), (2, long, "en", "s", len(long)), (3, "one", "en", "s", 3), (4, "one", "en", "s", 3), (4, "one", "en", "s", 3), (None, "no id here", "de", None, 10), (6, "   \n\t ", "fr", "s", 6)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").selectExpr("*", "1 as score", "'x' as key", "2 as node", "'y' as slot")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.where("false")
