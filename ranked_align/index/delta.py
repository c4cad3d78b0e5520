"""Incremental index: new sequences go to delta shards that are searched beside the main ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.alphabet import Alphabet
from ranked_align.index import build


def append(index: DataFrame, new_sequences: DataFrame, alphabet: Alphabet, depth: int = build.DEPTH) -> DataFrame:
    """Index rows of old and new sequences together; only the new ones are indexed. Delta shards have negative numbers."""
    delta = build.by_sequence(new_sequences, alphabet, depth)
    return index.unionByName(delta.withColumn("shard", -1 - F.col("shard")))


def compact(sequences: DataFrame, alphabet: Alphabet, depth: int = build.DEPTH, shard_symbols: int = build.SHARD_SYMBOLS) -> DataFrame:
    """Periodic rebuild of everything into full shards."""
    return build.by_sequence(sequences, alphabet, depth, shard_symbols)
