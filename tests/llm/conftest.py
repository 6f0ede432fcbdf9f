import pytest

LONG = " ".join(f"w{i % 997}" for i in range(30_000))


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty, blank and very long texts, repeated rows, ties, and columns with names that operators add."""
    rows = [
        (1, "a b c d e f g", "en", "s", 1.5),
        (1, "a b c d e f g", "en", "s", 1.5),
        (2, None, None, None, None),
        (3, "", "en", None, 0.0),
        (4, " \t\n ", "fr", "s", 0.0),
        (None, "null id text with some words", None, "s", 0.0),
        (5, LONG, "en", "s", 0.0),
        (6, "0123 4567", "fr", "s", 0.0),
        (7, "été déjà là où naïve ▁ 日本", "fr", "s", 0.0),
        (1, "same id other text", "en", "s", 0.0),
        (8, "x" * 60_000, "en", "s", 0.0),
        (9, "z\u0000y\u00a0w", "en", "s", 0.0),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, score double")


@pytest.fixture(scope="session")
def none(odd):
    return odd.where("false")
