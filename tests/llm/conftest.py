import pytest

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, kept string, size string, row string, h int, host string, key string, rid string, bin int"


def make(spark, rows):
    """Documents with further columns whose names clash with working names."""
    full = [(i, t, lang, source, None if t is None else len(t), "k", "s", "r", 1, "h", "y", "z", 2) for i, t, lang, source in rows]
    return spark.createDataFrame(full, COLUMNS)


LONG = " ".join(f"word{i % 977} x{i}" for i in range(30_000)) + "\n" + "a" * 20_000

EDGE_ROWS = [
    (1, None, None, None),
    (2, "", "en", "s1"),
    (3, "  \n\t \n", "en", "s1"),
    (4, "The cat sat.\nThe cat sat.", "en", None),
    (5, "the CAT sat.\nThe cat sat.", "en", "s2"),
    (5, "the CAT sat.\nThe cat sat.", "en", "s2"),
    (6, LONG, "en", "s2"),
    (7, "É Ünï ça été là où", "fr", "s3"),
    (8, "one", "en", "s3"),
    (9, "one two", None, "s3"),
    (None, "no id here", "en", "s3"),
    (10, "password = 'abcdefghijkl' mail a.b@c.de +49 170 1234567 10.0.0.1", "en", "s1"),
]


@pytest.fixture(scope="session")
def edge(spark):
    return make(spark, EDGE_ROWS)


@pytest.fixture(scope="session")
def empty(spark):
    return make(spark, [])
