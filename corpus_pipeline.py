"""Corpus preparation in stages; each reads what the one before it kept.

quality classifier -> exact dedup -> SimHash near-dedup -> source mixing -> packing
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tilegraph.llm import exact_dedup, mixing, packing, quality, simhash
from tilegraph.llm.common import checkpointed


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose probability of the best grade is at least one half."""
    return quality.keep_rated(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each text."""
    return exact_dedup.drop_copies(docs)


def drop_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return simhash.drop_near_copies(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Up to nine tenths of the tokens, dealt by the production weights, each document once at most."""
    mixed = mixing.mixed(docs, mixing.WEIGHTS, budget_percent=90, max_epochs=1)
    return mixed.select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of 2048-token sequences."""
    return packing.packed(docs)


STAGES = [("quality", classify), ("exact", drop_exact), ("near", drop_near), ("mix", mix), ("pack", pack)]

#: The classifier and the packing have no SQL form; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; each is stored before the next, so none runs twice and a lost executor costs one stage at most."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = checkpointed(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
