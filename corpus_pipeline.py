"""The corpus pipeline: each stage takes the documents that the one before kept, whole, and its decisions take effect.

Every stage takes nulls in any column, empty and very long texts, repeated rows and an empty table, and keeps extra columns; what it does with them is
stated at the operator that it calls. But for the last one, stages return the columns of the documents that they were given.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from meshspark.llm import decontaminate, jaccard_join, packing, quality, secret_scan
from meshspark.llm.common import table
from meshspark.plans.runtime import stage


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go, by their text alone; without labels or documents to learn from none is rejected."""
    return quality.keep_good(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one with the least id; five words and 0.8. Texts without words all stay."""
    return jaccard_join.keep_one(docs, words=5, percent=80)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go, whole or with other values in its slots; those without a text or an id stay."""
    return decontaminate.drop_leaked(docs, table(spark, sf_dir, "benchmark"))


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by marks, and n_chars follows; every row stays, a null text as it is."""
    return secret_scan.redact_documents(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The place of every piece of every document in a sequence; a null or empty text is its end id."""
    return packing.pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_classifier", quality_classifier),
    ("ngram_jaccard_join", ngram_jaccard_join),
    ("benchmark_decontamination", benchmark_decontamination),
    ("secret_scans", secret_scans),
    ("best_fit_packing", best_fit_packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to documents, each one's rows written as Parquet and read again by the next."""
    docs = table(spark, sf_dir, "documents")
    for name, function in STAGES[:-1]:
        docs = stage(function(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


#: Learning, similarity components, lexing and packing are beyond SQL; tests compare with brute force.
ORACLE_SQL = None
