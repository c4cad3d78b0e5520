"""Ranking by length-adjusted E values: a score is rarer in a short target than in a long one.

A settled interval is queued under the most favourable E value of the lengths below it; when it
comes up, its sequences are queued again with their own lengths and come out when they come up again.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align import bounds
from ranked_align.index.tree import ShardIndex, stored
from ranked_align.scoring import ScoringScheme
from ranked_align.search import engine
from ranked_align.search.engine import Query
from ranked_align.stats import ChanceModel


def ranked(index: ShardIndex, query: Query, scheme: ScoringScheme, model: ChanceModel, n: int) -> Iterator[tuple[int, int, float]]:
    """(sequence id, score, E) in rising order of E, one shard."""
    length = np.bincount(index.seq, minlength=len(index.seq_ids))
    shortest = int(length[length > 0].min()) if len(index) else 1
    m = len(query.codes)
    e = lambda s, size: model.target_e(s, m, n, int(size))
    queue: list[tuple] = []
    out: set[int] = set()
    tie = 0

    def flush(limit: float) -> Iterator[tuple[int, int, float]]:
        nonlocal tie
        while queue and queue[0][0] <= limit:
            key, _, seq, span, score = heapq.heappop(queue)
            if seq is None:
                for x in np.unique(index.seq[span[0]:span[1]]):
                    if int(x) not in out:
                        tie += 1
                        heapq.heappush(queue, (e(score, length[x]), int(index.seq_ids[x]), int(x), None, score))
            elif seq not in out:
                out.add(seq)
                yield int(index.seq_ids[seq]), score, key

    most = int(bounds.rest_gain(query.codes, scheme).max())
    for _, lo, hi, score, less in engine.settle(index, [query], scheme, "best"):
        for a, b, s in zip(lo.tolist(), hi.tolist(), score.tolist()):
            tie += 1
            best = min(int(length[x]) for x in np.unique(index.seq[a:b]))
            heapq.heappush(queue, (e(s, best), -tie, None, (a, b), s))
        if less < engine.FAR:
            yield from flush(np.nextafter(e(most - less, shortest), 0))
    yield from flush(float("inf"))


def search(index: DataFrame, queries: list[Query], scheme: ScoringScheme, model: ChanceModel, n: int) -> DataFrame:
    """query_id, seq_id, score, e_value; order by e_value, seq_id for the ranking. n: symbols of the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                for q in queries:
                    found = list(ranked(ix, q, scheme, model, n))
                    if found:
                        s, v, e = zip(*found)
                        yield pa.RecordBatch.from_pydict({"query_id": pa.array([q.query_id] * len(s), pa.int64()), "seq_id": pa.array(s, pa.int64()), "score": pa.array(v, pa.int32()), "e_value": pa.array(e, pa.float64())})

    rows = index.mapInArrow(run, "query_id bigint, seq_id bigint, score int, e_value double")
    return rows.groupBy("query_id", "seq_id").agg(F.max("score").alias("score"), F.min("e_value").alias("e_value"))
