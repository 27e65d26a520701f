import pytest

#: Nulls, empty and wordless texts, ties, repeated rows, and columns whose names clash with the operators' own.
ROWS = [
    (1, "The quick brown fox jumps over the lazy dog near the river bank today.", "en", "a"),
    (2, "The quick brown fox jumps over the lazy dog near the river bank today.", "en", "a"),
    (2, "The quick brown fox jumps over the lazy dog near the river bank today.", "en", "a"),
    (3, None, None, None),
    (4, "", "en", "b"),
    (5, "  \n\t ", "de", None),
    (None, "no id here", "en", "a"),
    (6, "Licensed under the Apache License, Version 2.0.\nMIT License; MIT license", "en", "c"),
    (7, "word " * 30_000, "en", "c"),
    (8, "é" * 50 + " ☃ \u0000 x", "fr", "c"),
]


@pytest.fixture(scope="session")
def odd(spark):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string")
    from pyspark.sql import functions as F

    for name in ("fp", "label", "row", "score", "w", "hits", "piece", "start", "length", "y", "path"):
        docs = docs.withColumn(name, F.lit("clash"))
    return docs.withColumn("n_chars", F.length("text").cast("long"))


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.limit(0)
