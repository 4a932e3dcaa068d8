import pytest
from pyspark.sql import functions as F

LONG = ("the quick brown fox jumps over a lazy dog near the river bank and keeps running until night falls " * 600).strip()


@pytest.fixture(scope="session")
def odd(spark):
    """Documents with nulls in every column, empty, blank and very long texts, repeated rows, and clashing columns."""
    text = " ".join(f"w{i}" for i in range(60))
    rows = [
        (1, None, "en", "a"), (2, "", "en", "a"), (3, "  \n\t ", None, None), (4, "12 34 !!", "de", "a"), (5, LONG, "en", "b"), (6, LONG, "en", "b"),
        (7, text, "en", None), (7, text, "en", None), (8, text + " tail", None, "a"), (None, text, "fr", "a"), (None, None, None, None), (9, "one two three", "en", "a"), (10, "ONE two\tthree", "en", "a"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    df = df.withColumn("n_chars", F.length("text").cast("long"))
    for c in ("score", "lang_pred", "predicted", "held_out", "n_tokens", "shard", "slot", "component_id", "set_id", "t1", "at", "cb_own", "key", "size"):
        df = df.withColumn(c, F.lit("own"))
    return df


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.where("false")


@pytest.fixture(scope="session")
def documents(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")


@pytest.fixture(scope="session")
def sf01():
    return "/root/testdata/sf0.01"
