"""The corpus pipeline: documents through five of the text operators, one table after another.

Each stage takes (spark, docs, sf_dir) and gives a frame; it is written as Parquet and read back as
the next stage's ``docs``.  All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from meshground.llm import bpe, decontaminate, line_dedup, near_dup, quality_rules
from meshground.llm.entries import tokenizer
from meshground.plans.staging import staged


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return quality_rules.kept_documents(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; so do documents of which no word is left."""
    return line_dedup.deduplicated(docs, drop_emptied=True, every=True, counts=False)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays."""
    return near_dup.one_of_each(docs)


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold benchmark passages go."""
    return decontaminate.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left, with the digests of ids and of the decoded bytes."""
    return bpe.encoded(docs, *tokenizer())


STAGES = [("quality_rules", rules), ("line_dedup", lines), ("near_dedup", near), ("decontamination", clean), ("byte_bpe", tokens)]

#: Line and near-duplicate decisions are not said in SQL; a test holds run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = staged(docs, name)
    return docs
