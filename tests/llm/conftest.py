import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and columns that clash with inner names."""
    long_text = " ".join(f"word{i % 977} and{i % 31}" for i in range(30_000))
    rows = [
        (1, "alpha beta gamma delta epsilon zeta", "en", "a", 10),
        (2, "alpha beta gamma delta epsilon zeta", "en", "a", 10),
        (2, "alpha beta gamma delta epsilon zeta", "en", "a", 10),
        (3, "", "en", "a", 0),
        (4, None, None, None, None),
        (5, " \t\n", "en", "b", 3),
        (6, "one", "en", "b", 3),
        (7, long_text, "en", "b", len(long_text)),
        (8, long_text, "de", "a", len(long_text)),
        (9, "alpha beta  gamma delta epsilon zeta\nmail x.y@example.com now", "en", None, 10),
        (10, "\U0001f600 smile caf\u00e9 \u4e2d\u6587 <|endoftext|> tail", "fr", "b", 10),
    ]
    df = spark.createDataFrame(rows, DOCS)
    return df.selectExpr("*", "1 AS id", "'x' AS host", "2 AS block", "'y' AS slot", "0 AS key", "0 AS label", "'z' AS digest", "7 AS _row")


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="session")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (6, 0, 1), (7, 1, 0), (None, 1, 1), (5, None, None), (3, 0, 0)], "doc_id long, quality int, toxic int")
