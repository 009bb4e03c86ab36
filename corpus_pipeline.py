"""Corpus pipeline: five stages over documents, each written as Parquet and read again by the next.

Null ids, null or empty texts, repeated rows, empty tables and extra columns pass as each
operator defines.  A stage keeps every document that its operator has nothing against.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from rulegrove.llm import bpe, decontamination, jaccard_join, quality_rules, secrets
from rulegrove.llm.exchange import lineage_cut

#: Words of a shingle and least similarity in per cent at which the near-duplicate stage links two documents.
STAGE_SHINGLE, STAGE_PERCENT = 5, 80


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the quality rules, without the lines that too many documents of their host hold."""
    return quality_rules.cleaned(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies; the stage links on five words and 0.8, not at the thin query's setting."""
    return jaccard_join.deduplicated(docs, shingle=STAGE_SHINGLE, percent=STAGE_PERCENT)


def clean_of_tests(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated by benchmark passages."""
    return decontamination.decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets masked in the text."""
    return secrets.redacted(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Per document: number of tokens and digests of the ids and the decoded bytes."""
    return bpe.query(docs)


STAGES = [("quality rules", rules), ("near duplicates", near_duplicates), ("decontamination", clean_of_tests), ("secret scan", without_secrets), ("byte-level BPE", tokens)]

#: Byte-pair merges are not expressible in SQL; the tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage; between stages documents lie in the shared checkpoint folder."""
    lineage_cut(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}")
        docs = spark.read.parquet(f"{base}/{k}")
    return STAGES[-1][1](spark, docs, sf_dir)
