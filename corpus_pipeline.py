"""Corpus preparation in stages: quality rules, near-duplicates, decontamination, personal data, packing.

Each stage works on all that its predecessor kept; all but the last return the columns of documents.
Null and empty texts fail the quality rules and go; an empty table packs into nothing; repeated rows
are one near-duplicate class.
"""

from __future__ import annotations

from bitextforge import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from bitextforge.llm import decontam, neardup, packing, pii, quality
from bitextforge.llm.common import durable, table


def _small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Long texts make wide rows: fewer of them travel to a Python worker at once (a runtime setting of the session)."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= rows:
        spark.conf.set(key, rows)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the text rules and whose host passes."""
    _small_batches(spark)
    return quality.keep(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each near-duplicate class."""
    _small_batches(spark)
    return neardup.keep_one(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of the benchmark."""
    _small_batches(spark)
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind."""
    _small_batches(spark)
    return pii.redact(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per packed piece."""
    _small_batches(spark)
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("best_fit_packing", best_fit_packing),
]

#: Neither merging by ranks nor packing can be said in SQL; tests compare with a brute-force run.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = durable(docs, name)
    return docs
