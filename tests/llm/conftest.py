from __future__ import annotations

import pytest
from pyspark.sql import types as T

SCHEMA = T.StructType(
    [T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())]
)


@pytest.fixture
def make(spark):
    """A documents table from texts, or from (doc_id, text, source) rows."""

    def build(rows):
        full = []
        for k, r in enumerate(rows):
            doc_id, text, source = r if isinstance(r, tuple) else (k, r, f"s{k % 3}")
            full.append((doc_id, text, "en" if k % 2 else "de", source, len(text) if text is not None else None))
        return spark.createDataFrame(full, SCHEMA)

    return build


@pytest.fixture
def odd(spark, make):
    """Nulls, empty and long texts, repeated rows, an extra column whose name clashes."""
    from pyspark.sql import functions as F

    long = " ".join(f"w{i % 97}" for i in range(30_000))
    rows = [(1, None, None), (2, "", "a"), (3, " \n\t ", "a"), (4, "one two three four five six", None), (4, "one two three four five six", None), (5, long, "b"), (None, "no id here at all", "b"), (6, "Ünï cödé ☃ 漢字", "c"), (7, "x", "c")]
    return make(rows).withColumn("kept", F.lit("clash")).withColumn("row", F.lit(1)).withColumn("block", F.lit(2)).withColumn("spans", F.lit(None).cast("string"))
