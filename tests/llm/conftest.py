"""Small document frames with awkward cases."""

import pytest


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empties, ties, repeated rows, a long text, and columns with clashing names."""
    rows = [
        (1, "A plain line of words here.\nAnd one more of them.", "en", "s", 1.0), (1, "A plain line of words here.\nAnd one more of them.", "en", "s", 1.0), (2, None, None, None, None), (3, "", "de", "", 0.0),
        (4, " \n\t\n ", "de", "s", 2.0), (None, "text without an id", "en", "s", 3.0), (5, "wort " * 30_000, "de", "s", 4.0), (6, "日本語 ☃ \U0001f600 é ñ", "xx", "s", 5.0), (7, "one two", "en", "s", 6.0), (8, "one two", None, "s", 7.0),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, score double").withColumnRenamed("source", "shard")


@pytest.fixture(scope="session")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="session")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")
