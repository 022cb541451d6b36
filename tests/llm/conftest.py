import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empty and long texts, ties, repeated rows, extra columns with clashing names."""
    texts = [None, "", "a b c d e", "A B c d e", "a b c d e", "x " * 5000, "mail me.too@host.example.org or +1 (437) 555-0689", " \t\n", "é ü ñ"]
    rows = [(k, t, "s" if k % 3 else None, "clash", 1.0) for k, t in enumerate(texts)] + [(2, "a b c d e", "s", "clash", 1.0)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, source string, h string, score double")


@pytest.fixture(scope="session")
def no_docs(spark, odd_docs):
    return odd_docs.limit(0)
