"""The corpus pipeline: language, quality rules, near duplicates, packing. Each stage calls one operator of closeset.llm.

A stage is (name, function of (spark, docs, sf_dir)). Between stages docs is written as Parquet to the shared
folder and read again. All stages but the last return the columns of documents.
"""

from __future__ import annotations

from closeset import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from closeset.llm.common import materialize
from closeset.llm.langid import keep_identified
from closeset.llm.minhash import drop_near_duplicates
from closeset.llm.packing import pack
from closeset.llm.quality_rules import keep_good


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is told from text, declaration and source stay."""
    return keep_identified(docs)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and are no outliers of their language and source stay."""
    return keep_good(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word shingles of similarity 0.8 or more stays: the least doc_id."""
    return drop_near_duplicates(docs, k=5, percent=80)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2048 tokens."""
    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), added_tokens=True)


STAGES = [("language_id", language), ("quality_rules", quality), ("near_dedup", near_duplicates), ("packing", packing)]
#: Language likelihoods, byte-pair encoding and the genetic search are not for SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
