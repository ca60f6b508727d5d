"""A corpus pipeline: each stage works on what its predecessor kept, written as Parquet and read again."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachlab.llm import decontaminate, language, near_dup, packing, pii
from reachlab.llm.common import shared_folder, small_batches, table
from reachlab.llm.queries import PII_KEY

#: A text is rejected where its language's score is lower. Measured on sf0.1, 600 texts learned per language: the other 7,600
#: score 0.355 and more (110 of under 60 characters among them), random letters (40 and more) 0.167 and less, Russian, Chinese,
#: Finnish, Hungarian, Polish and Turkish sentences 0.178 and less. Of random strings of 10 and 20 letters some score more.
MIN_LANGUAGE_SCORE = 0.2


def keep_known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter go, and those that no learned language claims; one without any training rows keeps all
    that have a letter. The label column is used for training alone."""
    small_batches(spark)
    model = language.train(docs)
    if model is None:
        return docs.where(F.col("text").rlike(r"\p{L}"))
    return language.keep_identified(docs, model, MIN_LANGUAGE_SCORE)


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each near-duplicate class stays, and so do null ids; of rows repeated to the
    letter one stays. An empty table stays empty; further columns are carried along, whatever their names."""
    return near_dup.one_of_each(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold an item of the table `benchmark` go, whatever their ids; null and empty texts stay."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def pseudonymize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay; validated personal data in their texts becomes pseudonyms, equal values equal ones."""
    return pii.pseudonymize(docs, PII_KEY)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per piece; a null text is one end id. With a small dictionary of words: workers that earlier stages have used
    are still there."""
    return packing.pack_sequences(docs, max_words=100_000)


STAGES = [
    ("language ID", keep_known_language),
    ("near-duplicates", keep_one_of_each),
    ("benchmark decontamination", drop_benchmark),
    ("PII", pseudonymize),
    ("packing", pack),
]

#: No stage but the fourth could be told in SQL; tests/llm holds the whole against a version in plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on `documents`; what they write goes to the shared folder."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
