import pytest

ROWS = [
    (1, "The quick brown fox jumps over the lazy dog\npassword = hunter2secret\nA line of some length that comes back again", "en", "a", 10),
    (2, None, None, None, None),
    (3, "", "en", "b", 0),
    (4, "The quick brown fox jumps over the lazy dog\npassword = hunter2secret\nA line of some length that comes back again", "en", "b", 10),
    (5, "Don't STOP <|endoftext|> café 日本語 123 ΣΑΣ you idiot", "fr", "c", 5),
    (6, "x" * 30_000, "en", "c", 30_000),
    (6, "x " * 5000, "en", "c", 10_000),
    (7, "short", "de", "a", 5),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def docs(spark):
    return spark.createDataFrame([(*r, "extra", 1.5) for r in ROWS], SCHEMA + ", piece string, score double").cache()


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)
