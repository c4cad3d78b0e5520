"""What is reported of the settled paths, and how answers are ranked."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.index.tree import ShardIndex, stored
from ranked_align.scoring import ScoringScheme
from ranked_align.search import engine
from ranked_align.search.engine import Query
from ranked_align.search.shardlocal import best_per_sequence
from ranked_align.stats import ChanceModel, e_value_col

__all__ = ["all_occurrences", "all_paths", "best_per_sequence", "rank", "with_e_value"]


def all_paths(index: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """Every settled path: query_id, shard, lo, hi (suffix ranks), score, path_seqs (number of suffixes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                for ids, lo, hi, score, _ in engine.settle(ShardIndex.unpack(row), queries, scheme):
                    yield pa.RecordBatch.from_pydict({"query_id": pa.array(ids, pa.int64()), "shard": pa.array([row["shard"]] * len(ids), pa.int64()), "lo": pa.array(lo, pa.int64()), "hi": pa.array(hi, pa.int64()), "score": pa.array(score, pa.int32())})

    return index.mapInArrow(run, "query_id bigint, shard bigint, lo bigint, hi bigint, score int")


def all_occurrences(index: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """Every target position where a settled path starts: query_id, seq_id, pos, score. Ties that a path's best hides are not promised."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                for ids, lo, hi, score, _ in engine.settle(ix, queries, scheme):
                    for q, a, b, s in zip(ids, lo, hi, score):
                        n = int(b - a)
                        yield pa.RecordBatch.from_pydict({"query_id": pa.array([int(q)] * n, pa.int64()), "seq_id": pa.array(ix.seq_ids[ix.seq_of(np.arange(a, b))], pa.int64()), "pos": pa.array(ix.pos_of(np.arange(a, b)), pa.int32()), "score": pa.array([int(s)] * n, pa.int32())})

    return index.mapInArrow(run, "query_id bigint, seq_id bigint, pos int, score int").groupBy("query_id", "seq_id", "pos").agg(F.max("score").alias("score"))


def rank(hits: DataFrame) -> DataFrame:
    """hits with rank: falling score, then seq_id, within each query."""
    return hits.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "seq_id")))


def with_e_value(hits: DataFrame, lengths: DataFrame, n: int, model: ChanceModel, ceiling: float | None = None) -> DataFrame:
    """hits with e_value; lengths: query_id, m (a small set); ceiling: drop answers above it."""
    out = hits.join(F.broadcast(lengths.select("query_id", "m")), "query_id").withColumn("e_value", e_value_col(F.col("score"), F.col("m"), F.lit(n), model)).drop("m")
    return out if ceiling is None else out.where(F.col("e_value") <= ceiling)
