"""From raw documents to a training mixture: five stages, each an operator of ``flowstore.llm`` over all that the stage
before it kept.

1. ``language_id``: fits the classifier on the documents it is given and keeps those whose language it recognises
   (letters in the text, calibrated score of 0.5 or more).
2. ``near_duplicates``: of each group of texts linked at Jaccard 0.75 over five-word shingles, the smallest doc_id stays.
3. ``decontaminate``: spans that share ten words in a row with a benchmark item are cut out; a document goes only if no
   word is left of it.
4. ``personal_data``: personal data in plain or disguised form is replaced by its kind.
5. ``mix_sources``: capped water-filling; the result holds a row for each repetition of a document, with ``size``,
   ``source_size``, ``target``, ``epoch`` and ``taken`` beside the columns of documents.

All stages but the last return the columns of documents; where a text changes, n_chars follows it.  Nulls, empty tables
and further columns are handled as the operators' docstrings say.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from flowstore.llm import decontam, langid, mixing, neardup, pii
from flowstore.llm._common import documents, scratch_dir


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return langid.accepted(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.survivors(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.cleaned(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.redacted(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs)


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontaminate", decontaminate),
    ("personal_data", personal_data),
    ("mix_sources", mix_sources),
]

#: The language stage learns a model, which SQL can't express; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what a stage returns is written as Parquet and read again as the next one's input."""
    docs = documents(spark, sf_dir)
    folder = f"{scratch_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES[:-1]:
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{folder}/{name}")
        docs = spark.read.schema(out.schema).parquet(f"{folder}/{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
