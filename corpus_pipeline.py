"""From raw documents to packed training sequences, in five stages.

Each stage is a function of (spark, docs, sf_dir).  Its result is written as
Parquet in the shared folder and read again as the documents of the next.  All
but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphstep.llm import near_dup, packing, quality_rules, secrets, substring_dedup
from graphstep.store import stage


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the current policy of quality rules passes."""
    return quality_rules.ledger(docs).where(quality_rules.passes()).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: five-word shingles, similarity 0.8."""
    return near_dup.drop_near_duplicates(docs)


def substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the windows that an earlier one has; untouched texts stay as they are."""
    out = substring_dedup.remove_repeated_windows(docs)
    text = F.when(F.col("n_removed") > 0, F.col("kept_text")).otherwise(F.col("text"))
    return out.withColumn("text", text).withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with their secrets replaced by a mark."""
    return secrets.find_secrets(docs, redact="[SECRET]").withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents, placed in training sequences."""
    return packing.pack(docs)


STAGES = [("quality rules", quality), ("MinHash near-dedup", near_duplicates), ("substring dedup", substrings), ("secret scans", secret_scan), ("best-fit packing", packed)]

#: SQL cannot express the trained tagger and the packing; tests compare with a plain form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, function in STAGES:
        docs = stage(function(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
