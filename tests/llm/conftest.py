import pytest

ODD = [
    (1, None),
    (2, ""),
    (3, " \n\t "),
    (4, "same words here again and again and again"),
    (5, "same words here again and again and again"),
    (5, "same words here again and again and again"),
    (None, "a text without an id but with words"),
    (6, "one"),
    (7, "One"),
    (8, "long " * 40_000),
    (9, "é ü \U0001f600 ñ mixed code points"),
]


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and very long texts, ties, repeated rows, and columns whose names may clash."""
    return spark.createDataFrame(
        [(i, t, "x", "y", 1, 2) for i, t in ODD],
        "doc_id long, text string, id string, component string, n int, key int",
    )


@pytest.fixture(scope="session")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="session")
def texts(spark, sf):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
