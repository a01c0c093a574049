import random

import pytest


@pytest.fixture(scope="session")
def words():
    rng = random.Random(7)
    return ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(400)]


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empty and long texts, repeated rows, extra columns with clashing names."""
    rows = [(1, "alpha beta gamma delta epsilon", "en", "a"), (2, None, None, None), (3, "", "en", "a"), (None, "x y", "de", "b"), (4, "alpha beta gamma delta epsilon", "en", "a"), (4, "alpha beta gamma delta epsilon", "en", "a"), (5, "long word " * 3000, "fr", "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    for c in ("key", "node", "size", "start", "raw", "ids", "fp", "range", "s", "block"):
        from pyspark.sql import functions as F

        df = df.withColumn(c, F.lit("clash"))
    return df
