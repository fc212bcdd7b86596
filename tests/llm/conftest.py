import pytest

LONG = "word " * 60_000 + "x" * 50_000

DOCS = "doc_id long, text string, lang string, source string, n_chars long, score double, keep string, shard int, g string, th long, bands string, `__label` string, row string"


@pytest.fixture(scope="session")
def messy(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and columns that clash with the operators' own."""
    base = "The quick brown fox jumps over the lazy dog near the river bank while seven quiet birds watch from the old stone bridge today"
    rows = [
        (1, base, "en", "a", 10),
        (1, base, "en", "a", 10),
        (2, base, "en", "a", 10),
        (3, None, "en", "a", None),
        (None, base + " again", None, None, 5),
        (None, None, None, None, None),
        (4, "", "de", "b", 0),
        (5, "   \n\t", "de", "b", 3),
        (6, LONG, "en", "b", len(LONG)),
        (7, "!!! ??? ###", None, "b", 11),
        (8, "one", "en", "", 3),
        (9, "zwei drei", "de", None, 9),
        (10, "naïve café \u0000 𝔘𝔫𝔦 😀 <|endoftext|>", "fr", "c", 30),
    ]
    return spark.createDataFrame([(*r, 1.0, "k", 3, "g", 4, "b", "l", "r") for r in rows], DOCS)


@pytest.fixture(scope="session")
def nothing(messy):
    return messy.limit(0)
