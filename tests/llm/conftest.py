import pytest

#: Rows that every operator must take: nulls, empty and blank texts, repeats, a very long text, extra columns.
ROWS = [
    (1, "one two three four five six seven eight nine ten eleven", "en", "a", 55),
    (1, "one two three four five six seven eight nine ten eleven", "en", "a", 55),
    (2, None, None, None, None),
    (3, "", "en", "a", 0),
    (4, " \n\t ", "en", "b", 4),
    (None, "no id here but some words to read all the same ok", "en", "b", 10),
    (5, "word " * 50_000, "en", "b", 250_000),
    (6, "Solo", "en", None, 4),
    (7, "ünïcode ✓ tëxt — mit Umlauten, 日本語 und▁Marke\x00", "de", "c", 40),
]


@pytest.fixture(scope="session")
def odd(spark):
    """The odd rows, with extra columns whose names operators also use."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame(ROWS, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for name in ("key", "size", "score", "id", "n", "cell", "kept", "row", "path", "spans", "target", "__size"):
        df = df.withColumn(name, F.lit("x"))
    return df


@pytest.fixture(scope="session")
def none(odd):
    return odd.where("false")
