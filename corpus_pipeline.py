"""A corpus pipeline: quality rules, near-duplicates, source weights, byte-level BPE.

Every stage works on all rows that the one before kept, and returns the columns of documents, but for the last,
which returns the ids of each text and what they decode to. Null texts fail the quality rules; the stages' modules say what else
they do with nulls, empty tables, repeated rows and further columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kindgraph.llm import bpe, common, mixing, quality, simhash


def _numbered(docs: DataFrame, key: str) -> DataFrame:
    """docs with a row number: decisions are joined to rows by it, so repeated ids do no harm. Stages read written tables, whose scans number rows alike."""
    return docs.withColumn(key, F.monotonically_increasing_id())


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and are no outliers of their language and source."""
    (key,) = common.fresh(docs, "row")
    rows = _numbered(docs, key)
    kept = quality.judged(rows, id_col=key).where("kept").select(F.col("doc_id").alias(key))
    return common.picked(rows, key, kept.withColumnRenamed(key, "node")).drop(key)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of texts with 0.8 or more of their five-word shingles in common."""
    return simhash.one_of_each(docs)


def source_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents by the budgets of domains, languages and sources; a document that is taken more than once is there as often."""
    (key,) = common.fresh(docs, "row")
    rows = _numbered(docs, key)
    taken = mixing.mixed(rows, mixing.domain_of(F.coalesce(F.col("source"), F.lit(""))), share_percent=80, epochs=1, weights=mixing.WEIGHTS, id_col=key).select(F.col("doc_id").alias("node"), "copies")
    return common.picked(rows, key, taken, "copies").drop(key)


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every text."""
    from kindgraph import _tokenizer_assets as P

    return bpe.digests(docs, P.path("byte_bpe_50k.tiktoken"), P.PATTERN)


STAGES = [
    ("quality rules", quality_rules),
    ("SimHash near-dedup", near_duplicates),
    ("mixing sources to target weights", source_weights),
    ("byte-level BPE", byte_bpe),
]
#: Outliers, similarity links and BPE are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if stage is not byte_bpe:
            docs = common.saved(docs, "stage")
    return docs
