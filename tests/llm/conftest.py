import pytest

ROWS = [
    (1, None, "en", "a", 0), (2, "", "en", "a", 0), (3, "\n\n", None, "a", 2), (4, "one two three", "en", None, 13), (5, "one two three", "en", "a", 13),
    (None, "a text without an id\nand a second line", "de", "b", 3), (6, "x " * 30000, "en", "a", 60000), (7, "same\tWORDS here again and Again " * 3, "fr", "b", 90),
    (7, "same\tWORDS here again and Again " * 3, "fr", "b", 90), (8, "é à ü 😀 mail me a@b.co or +1 (743) 555-3824 from 10.0.0.1", "es", "c", 55),
]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and long texts, ties and repeated rows, and columns whose names clash with internal ones."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame(ROWS, SCHEMA)
    for name in ("size", "shard", "slot", "n_lines", "n_dropped", "bucket", "kept", "row", "kind", "base", "task", "rank", "key", "h", "n_words", "score", "path", "item_id", "root"):
        df = df.withColumn(name, F.lit("clash"))
    return df.cache()


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.limit(0)


@pytest.fixture(scope="session")
def small(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
