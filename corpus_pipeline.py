"""Corpus preparation in five stages, each an operator of ranked_align.llm on all that is left.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns
of documents. run() applies them in order, with a checkpoint in the shared folder after each.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ranked_align.llm import decontaminate, language, mixing, nearsketch, plans, sharding
from ranked_align.session import ship


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter go, and those long enough to be judged that no learned language claims."""
    ship(spark)
    return language.known(docs, language.train(docs))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates (five-word shingles, similarity 0.8 or more) stays, the one of the smallest id."""
    ship(spark)
    names = docs.columns
    kept = nearsketch.near_duplicates(docs, width=5, percent=80).where("kept").select(plans.ordered_id().alias("_k")).distinct()
    # One shuffle of the texts serves the join and the removal of repeated rows.
    out = docs.withColumn("_k", plans.ordered_id()).join(kept, "_k", "left_semi").dropDuplicates(["_k", "text"])
    return out.select(*names)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return decontaminate.clean(docs, plans.documents(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs)


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.assign(docs)


STAGES = [
    ("language", identify_language),
    ("near_dedup", drop_near_copies),
    ("decontaminate", drop_benchmark_leaks),
    ("mix", mix_sources),
    ("shard", shard),
]

#: Near duplicates and a trained model are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole documents table."""
    ship(spark)
    docs = plans.documents(spark, sf_dir)
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = plans.cut(docs)
    return docs
