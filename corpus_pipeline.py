"""The corpus pipeline: from raw documents to tokens, in five stages.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; it is written as Parquet and read again as the next
one's docs. All but the last return the columns of documents, extra ones included. No SQL expresses a suffix array, a trained
network or BPE merges, so ORACLE_SQL is None; tests/llm/test_pipeline.py compares every stage with brute force.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from gramscope.llm import bpe, decontam, repetition, secrets, simhash
from gramscope.llm.common import read, shared_folder


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that aren't mostly repetition. Rows with a null or empty text stay, as nothing repeats in them; each of
    several equal rows is judged by itself, so all stay or all go; a null doc_id makes no difference."""
    return repetition.without_repetitive(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one with the smallest doc_id. Rows with a null doc_id, a null text or
    a text without tokens stay. Of rows that repeat a doc_id with the same text one stays; those with other texts are
    documents of their own."""
    return simhash.without_near_duplicates(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark item. Rows with a null or empty text stay; null or empty items match nothing; equal rows
    all stay or all go."""
    return decontam.without_contaminated(docs, read(spark, sf_dir, "benchmark"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets in their texts masked and n_chars adjusted. Null and empty texts stay as they are; every row is
    kept, equal ones too, and masked alike."""
    return secrets.redacted(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with tokens and n_tokens: null for a null text, none and 0 for an empty one. Columns of docs that have
    these names are replaced; equal rows have equal tokens."""
    return bpe.with_tokens(docs)


STAGES = [("quality_rules", quality_rules), ("simhash_near_dedup", near_duplicates), ("decontamination", decontamination), ("secret_scan", secret_scan), ("bpe", tokens)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read again; what the next one has read is deleted."""
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs, last = read(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if last:
            path = spark._jvm.org.apache.hadoop.fs.Path(last)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        last = f"{folder}/{name}"
    return STAGES[-1][1](spark, docs, sf_dir)
