import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, length long, _bucket string, rank int"
LONG = "Um die Ecke, " + "ab cd\n" * 30_000


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in any column, empty and very long texts, ties, repeated rows and extra columns with clashing names."""
    rows = [
        (1, "The quick brown fox jumps over it.\nthe QUICK brown fox  \n\n x", "en", "a", 3, 1, "u", 1),
        (2, "  the quick brown fox\nIl était une fois", "fr", "a", None, 1, "u", 1),
        (2, "  the quick brown fox\nIl était une fois", "fr", "a", None, 1, "u", 1),
        (3, None, None, None, None, None, None, None),
        (4, "", "en", "b", 0, 0, "v", 0),
        (5, LONG, "de", "a", 1, 1, "v", 2),
        (6, LONG, "de", None, 1, 1, "v", 2),
        (None, "no id at all here", None, "b", 1, 1, "w", 3),
        (7, "\x00퟿ é́ 日本語 <|endoftext|> $$$ 'tis", "en", "c", 1, 1, "w", 3),
        (8, "   \n\t ", "en", "c", 1, 1, "w", 3),
    ]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def small(spark):
    return spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
