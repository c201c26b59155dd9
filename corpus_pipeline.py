"""The corpus pipeline: quality, exact copies, near copies, source mix, tokens.

Each stage takes (spark, docs, sf_dir) and works on all rows that the one before it kept; all but the last return the
columns they were given.  A stage's result is written as Parquet and reread as the next one's ``docs``.

Nulls in any column, empty texts, repeated rows and empty tables are handled as the stage's operator says.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from itemlattice.llm import byte_bpe, exact_dedup, near_copies as simhash, quality_cnn, source_mix
from itemlattice.llm.common import written


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier scores below its threshold go; it learns from the labels of documents outside the held-out fold."""
    return quality_cnn.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts (white space aside) stays: the longest, then the smallest doc_id."""
    return exact_dedup.keep_first(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays, the smallest doc_id: SimHash fingerprints of five-word shingles, each pair confirmed to be alike to 0.8."""
    return simhash.keep_one(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole documents, as often as their source's target takes them."""
    return source_mix.materialise(docs, source_mix.mix(docs, cut=False))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens and digests of the ids and of what they decode to."""
    return byte_bpe.round_trip(docs)


STAGES = [("quality", quality), ("exact_copies", exact_copies), ("near_copies", near_copies), ("mix", mix), ("tokens", tokens)]

#: The classifier and the byte-pair encoder can't be written in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
