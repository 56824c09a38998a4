import pytest
from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("source", T.StringType()), T.StructField("size", T.StringType()), T.StructField("shard", T.StringType())])


def prose(i, n=60):
    """Distinct words with English function words among them."""
    stop = ("the", "of", "and", "to")
    return " ".join(stop[k % 4] if k % 3 == 0 else f"w{(i * 7919 + k * 104729) % 99991}x" for k in range(n))


@pytest.fixture
def odd_docs(spark):
    """Nulls, empty and very long texts, repeated rows, columns whose names clash."""
    long = " ".join(f"v{k}" for k in range(60_000))
    rows = [
        (1, prose(1), "a", "x", "s"), (2, None, None, None, None), (3, "", "a", "y", None), (None, prose(4), "b", "z", "s"), (5, long, "b", "q", "s"),
        (6, "one two", "a", None, "s"), (7, prose(1), "a", "x", "s"), (7, prose(1), "a", "x", "s"), (8, " \n\t ", "c", "x", "s"), (9, prose(9) + "\n" + prose(9), None, "x", "s"),
    ]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture
def no_docs(spark):
    return spark.createDataFrame([], DOCS)
