import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"word{i % 977} thing{i % 61}" for i in range(6000))


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, and extra columns with clashing names."""
    rows = [
        (1, "The quick brown fox jumps over the lazy dog today.\nShort.\nAnother line that is long enough here.", "en", "a", 10),
        (2, "The quick brown fox jumps over the lazy dog today.\nSomething else is written in this line.", "en", "a", 10),
        (3, None, "en", "b", None),
        (4, "", "de", "b", 0),
        (5, LONG, "en", "c", len(LONG)),
        (6, LONG, None, None, len(LONG)),
        (6, LONG, None, None, len(LONG)),
        (None, "Ein kurzer Satz mit einigen deutschen Worten darin.", "de", "c", 5),
        (7, "12345 !!! ...", "en", "a", 13),
        (8, "Ein kurzer Satz mit einigen deutschen Worten darin.", "de", None, 5),
        (9, "\n\n \n", "de", "a", 4),
    ]
    docs = spark.createDataFrame(rows, SCHEMA)
    from pyspark.sql import functions as F

    return docs.select("*", *[F.lit("x").alias(c) for c in ("fp", "line", "number", "component_id", "part", "rank", "weight", "block", "key", "own", "removed_lines_")])


@pytest.fixture(scope="session")
def none(odd):
    return odd.where("false")
