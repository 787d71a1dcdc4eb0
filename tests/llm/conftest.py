from __future__ import annotations

import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and blank texts, repeated rows, a long text, and extra columns with awkward names."""
    long = " ".join(f"w{i % 977}" for i in range(60_000))
    rows = [(1, None, None, 5), (2, "", "a", 5), (3, "   \n", "a", None), (4, "one two", "b", 1), (4, "one two", "b", 1), (5, long, "b", 2), (6, long, None, 2), (None, "a b c d e f g", "b", 0)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, key long").selectExpr("*", "key AS n", "key AS score", "key AS sig", "key AS p")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.filter("false")
