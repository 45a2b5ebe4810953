import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"w{i % 977}x{i}" for i in range(30_000))
PASSAGE = " ".join(f"shared{i}" for i in range(70))


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, and columns that clash with results."""
    from pyspark.sql import functions as F

    rows = [
        (1, "Alpha beta gamma", "en", "src1", 16), (2, "Alpha beta gamma", "en", "src1", 16), (3, "", "en", "src2", 0), (4, None, None, None, None), (5, " \t\n ", "de", "src2", 4),
        (6, LONG, "fr", "src3", len(LONG)), (7, LONG + " end", None, "src3", None), (8, "one " + PASSAGE + " two", "en", "src4", 1), (9, PASSAGE + "\n" + PASSAGE, "en", "src4", 1),
        (10, "É  x y z", "es", "src5", 9), (10, "É  x y z", "es", "src5", 9), (11, "a a a a a a a a a a " * 40, "en", "src5", 1), (None, "no id here", "en", "src1", 1), (12, "x", "en", "src1", 1),
    ]
    df = spark.createDataFrame(rows, DOC)
    for name in ("id", "body", "kept", "shard", "slot", "bucket", "key", "n", "fp", "words", "score", "component_id", "_row"):
        df = df.withColumn(name, F.lit("clash"))
    return df


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], DOC)


@pytest.fixture(scope="session")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")
