import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in any column, empty and blank texts, ties, repeated rows, odd letters, a long text, special strings, columns with clashing names."""
    rows = [
        (1, "The cat sat on the mat. " * 8, "en", "a", 5),
        (1, "The cat sat on the mat. " * 8, "en", "a", 5),
        (2, None, None, None, None),
        (3, "", "en", "b", 0),
        (4, " \n\t ", "en", "b", 4),
        (5, "The cat sat on the mat. " * 8 + "And then?", "en", "c", 0),
        (6, "<|endoftext|> ΑΣ ΌΣΟΣ İ ½ ² 😀 日本語 ẹ́", "xx", "c", 0),
        (7, "word " * 20000, "en", "c", 0),
        (7, "another text of the same id", "en", "c", 0),
        (None, "a text without an id " * 5, "en", None, 0),
        (None, None, None, None, None),
        (-9, "x", "en", "c", 0),
    ]
    df = spark.createDataFrame(rows, DOCS)
    from pyspark.sql import functions as F

    return df.select("*", F.lit(1).alias("fp"), F.lit(2).alias("row"), F.lit("z").alias("component"), F.lit(3).alias("rep"), F.lit(None).cast("string").alias("starts"), F.lit(0).alias("span_doc"))


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
