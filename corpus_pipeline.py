"""From documents to token digests: rejects poor documents, keeps one of each group of near copies, mixes the sources and encodes.

Every stage works on all rows that its predecessor kept and, but for the last, returns the columns of documents. Nulls, empty and repeated
rows are treated as the operators' docstrings say.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphcarve.llm import byte_bpe, mixing, near_copies, quality_classifier, quality_rules
from graphcarve.llm.common import documents, tune, written


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what the quality classifier, trained on the labels of these documents, rejects."""
    tune(spark)
    return quality_classifier.keep(docs, quality_classifier.train(docs, documents(spark, sf_dir, "labels")))


def sound_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what the quality rules reject."""
    return quality_rules.keep(docs)


def distinct_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies: similarity 0.8 or more on five-word shingles."""
    return near_copies.dedup(docs)


def mixed_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes documents of each source up to its target, some more than once."""
    return mixing.emit(docs)


def encoded_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return byte_bpe.digests(docs)


STAGES = [
    ("quality classifier", good_documents),
    ("quality rules", sound_documents),
    ("simhash near-dedup", distinct_documents),
    ("mixing sources", mixed_documents),
    ("byte-level bpe", encoded_documents),
]

#: SQL has no counterpart of the classifier and of the encoder; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name.replace(' ', '-')}")
    return STAGES[-1][1](spark, docs, sf_dir)
