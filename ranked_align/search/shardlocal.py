"""Search of all shards of an index: each task searches its shards, then answers are merged.

Queries and scores travel with the code; their number is checked. Answers of a shard are already one
row for each query and sequence; the merge is a partial maximum before its shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranked_align import bounds
from ranked_align.index.tree import ShardIndex, stored
from ranked_align.kernel import PruneRules
from ranked_align.scoring import ScoringScheme
from ranked_align.search import engine
from ranked_align.search.engine import Counters, Query

#: Queries sent with the code at most; larger sets are searched in slices.
MOST_QUERIES = 100_000
HITS = "query_id bigint, seq_id bigint, score int"


def queries_of(frame: DataFrame, scheme: ScoringScheme, min_score: int | str = "min_score") -> list[Query]:
    """Query objects from rows (query_id, q[, min_score]); min_score: one value, or the name of a column."""
    column = F.col(min_score) if isinstance(min_score, str) else F.lit(min_score)
    rows = frame.select(F.col("query_id").cast("bigint"), F.col("q").cast("string"), column.cast("int")).limit(MOST_QUERIES + 1).collect()
    if len(rows) > MOST_QUERIES:
        raise ValueError(f"over {MOST_QUERIES} queries; search them in slices")
    out = []
    for i, q, s in rows:
        codes = scheme.alphabet.codes(q or "")
        if not len(codes):
            raise ValueError(f"query {i} is empty")
        bounds.check(s)
        out.append(Query(int(i), codes, int(s)))
    return out


def _arrays(q, s, v) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"query_id": pa.array(q, pa.int64()), "seq_id": pa.array(s, pa.int64()), "score": pa.array(v, pa.int32())})


def raw_hits(index: DataFrame, queries: list[Query], scheme: ScoringScheme, schedule: str = "level", rules: PruneRules = PruneRules()) -> DataFrame:
    """Answers of each shard, not merged."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                yield _arrays(*engine.hits(ShardIndex.unpack(row), queries, scheme, schedule, rules))

    return index.mapInArrow(run, HITS)


def best_per_sequence(hits: DataFrame) -> DataFrame:
    """The strongest alignment of each query and sequence."""
    return hits.groupBy("query_id", "seq_id").agg(F.max("score").alias("score"))


def ranked_search(index: DataFrame, queries: list[Query], scheme: ScoringScheme, top_k: int | None = None, schedule: str = "level", rules: PruneRules = PruneRules()) -> DataFrame:
    """query_id, seq_id, score of every sequence whose best local alignment reaches the query's threshold.

    With top_k, answers that rank (with ties) within the k best; shards stop early.
    """
    if top_k is None:
        return best_per_sequence(raw_hits(index, queries, scheme, schedule, rules))
    ids = np.array([q.query_id for q in queries], np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                for place, seq, score in engine.ranked_all(ShardIndex.unpack(row), queries, scheme, top_k):
                    yield _arrays(ids[place], seq, score)

    best = best_per_sequence(index.mapInArrow(run, HITS))
    w = Window.partitionBy("query_id").orderBy(F.desc("score"))
    return best.withColumn("_r", F.rank().over(w)).where(F.col("_r") <= top_k).drop("_r")


def counted(index: DataFrame, queries: list[Query], scheme: ScoringScheme, schedules: str | tuple[str, ...] = "level", rules: PruneRules = PruneRules()) -> DataFrame:
    """query_id, m, columns, live_cells: work of the search, summed over shards. Counts are rows, not accumulators, so retries count once.

    With several schedules a shard is searched by each in one task, and a column schedule tells them apart.
    """
    names = [schedules] if isinstance(schedules, str) else list(schedules)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                for name in names:
                    c = Counters()
                    for _ in engine.settle(ix, queries, scheme, name, rules, c):
                        pass  # answers are not asked for
                    ids = [q.query_id for q in queries]
                    yield pa.RecordBatch.from_pydict({"schedule": pa.array([name] * len(ids), pa.string()), "query_id": pa.array(ids, pa.int64()), "m": pa.array([len(q.codes) for q in queries], pa.int32()), "columns": pa.array([c.columns.get(i, 0) for i in ids], pa.int64()), "live_cells": pa.array([c.live.get(i, 0) for i in ids], pa.int64())})

    rows = index.mapInArrow(run, "schedule string, query_id bigint, m int, columns bigint, live_cells bigint")
    keys = ["query_id", "m"] if isinstance(schedules, str) else ["schedule", "query_id", "m"]
    return rows.groupBy(*keys).agg(F.sum("columns").alias("columns"), F.sum("live_cells").alias("live_cells"))
