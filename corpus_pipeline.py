"""Corpus pipeline: five of the text operators one after another over `documents`, each stage written as Parquet and read again.

Defined results: all stages but the last keep the columns of documents, whatever their names, and pass columns through that they don't state. Null and empty
texts stay to the end of the fourth stage and have no words to pack; a null doc_id is an ordinary row to every stage. Equal rows get equal results in
the first, second and fourth stage, and the third keeps one of them. Ties: resampling keeps all rows tied with its last key, line dedup keeps the first
place by doc_id (null last), text hash and line, near dedup the smallest doc_id (null last), then text hash; packing goes by doc_id
and text hash. Empty tables give an empty result; without labels the first stage keeps every row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from edgetile.iterate import drop, scratch
from edgetile.llm import importance, jaccard, lines, packing, pii
from edgetile.llm.common import load


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the importance resampling draws."""
    return importance.resample(docs, load(spark, sf_dir, "labels"), full_rows=True)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later repeated runs of lines deleted; a document with nothing else goes."""
    return lines.dedup(docs, drop_emptied=True)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return jaccard.dedup(docs)


def redaction(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and secrets replaced by marks."""
    return pii.redact(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The words of the documents in bins: which words of which document each bin holds."""
    return packing.best_fit(docs)


STAGES = [("quality", quality), ("line_dedup", line_dedup), ("near_dedup", near_dedup), ("pii", redaction), ("packing", packed)]

#: Resampling with noise, extension of matches, randomised joins, belief propagation and best fit are beyond SQL: tests hold it against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    folder = scratch(spark, "pipeline")
    for k, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{k}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if k:
            drop(spark, before)
        before = path
    return docs
