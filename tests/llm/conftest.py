import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, kept string"
BASE = "the quick brown fox jumps over the lazy dog while seven wizards quietly box with gloves and many more words follow here to be sure"
ROWS = [
    (1, None, None, None, None, 0.5, "x"),
    (2, "", "en", "a", 0, 0.5, "x"),
    (3, "  \n\t ", "en", "a", 5, 0.5, "x"),
    (4, BASE, "en", "a", len(BASE), 0.5, "x"),
    (5, BASE, "en", "b", len(BASE), 0.5, "x"),
    (5, BASE, "en", "b", len(BASE), 0.5, "x"),  # a repeated row
    (6, BASE + " end", "de", "b", len(BASE) + 4, 0.5, "x"),
    (7, "Straße été ñandú 你好 🙂", "de", "c", 20, 0.5, "x"),
    (8, "word " * 60_000, "en", "c", 300_000, 0.5, "x"),
    (9, 'token = "abcdef0123456789abcdef0123456789abcd" fin', "en", "c", 50, 0.5, "x"),
    (None, "no id here at all", "en", "c", 17, 0.5, "x"),
]


@pytest.fixture(scope="session")
def odd(spark):
    """Null, empty, very long, repeated and clashing rows."""
    return spark.createDataFrame(ROWS, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)
