"""The training-data pipeline: each stage applies one operator to what the one before it kept.

Stages take (spark, docs, sf_dir) and return a DataFrame, written as Parquet and read again as the
next stage's ``docs``. All but the last keep the columns of ``docs``, whatever their names and number.

Defined results, in every stage: a null text counts as empty; rows without doc_id are judged by their text
like others, but for near copies, where they stay; an empty table gives an empty result; texts of any
length are read whole. Ties go to the smallest doc_id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from topictree.llm import decontamination, exact_dedup, near_dup, packing, quality
from topictree.session import written


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier doesn't reject (operator 9); a score of exactly the cut stays, rows that repeat are judged alike."""
    return quality.accepted(docs, quality.quality_model(spark, docs, sf_dir))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first of equal texts (operator 8): empty texts are equal, rows that repeat leave one, rows without doc_id go only when another row has their text."""
    return exact_dedup.deduplicated(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates (operator 5), the smallest doc_id; texts of one doc_id are told apart."""
    return near_dup.one_of_each(docs)


def drop_test_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages of the benchmark (operator 10); without items all stay."""
    return decontamination.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4096 ids (operator 4); rows that repeat are packed each, an empty text is one id."""
    return packing.packed(docs, **packing.public_tokenizer())


STAGES = [("quality", keep_quality), ("exact_dedup", drop_copies), ("near_dedup", drop_near_copies), ("decontamination", drop_test_passages), ("packing", pack)]

#: Trained models and sampled signatures can't be said in SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``, each written to the shared folder."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
