"""A training-data pipeline over the documents table: five stages, each written and read again before the next.

Toxic documents go, one document of each group of near duplicates stays, documents that hold windows of the benchmark go,
secrets are replaced by marks, and the mix tells how many words of each document to take.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from setlens.llm.common import cut, table
from setlens.llm.decontaminate import drop_contaminated
from setlens.llm.jaccard import keep_one
from setlens.llm.mixing import mix_sources
from setlens.llm.secret_scan import redact_secrets
from setlens.llm.toxicity import drop_toxic


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return redact_secrets(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mix_sources(docs)


STAGES = [("toxicity", toxicity), ("near duplicates", near_duplicates), ("decontamination", decontamination), ("secrets", secrets), ("mixing", mixing)]
#: The toxicity models and zstandard's output aren't expressible in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
