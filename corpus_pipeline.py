"""Documents to packed training sequences, in five stages.

Each stage works on all that the one before it kept and, but for the last, returns the columns of
``documents``. ``run`` writes each stage's rows as Parquet in the shared folder and reads them
again, so a lost executor costs one stage's tasks at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from itemspark.llm import langid, near_dup, packing, pii, quality
from itemspark.session import cut, table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that pass the base rule and the isolation forest, calibrated on ``labels``."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text is near a centroid of a learned language."""
    return langid.keep_known(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies: five-word shingles, similarity of 0.8 or more."""
    return near_dup.keep_one(docs, width=5, percent=80)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, with personal data and disclosing terms taken out of their texts."""
    return pii.sanitise(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences of 4096 tokens."""
    return packing.pack(docs)


STAGES = [("quality_rules", quality_rules), ("language", language), ("near_duplicates", near_duplicates), ("personal_data", personal_data), ("pack", pack)]

#: The forest, the centroids and the tokenizer are beyond SQL; tests/llm compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = cut(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
