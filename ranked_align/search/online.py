"""Answers in falling order of score, in pages, before the search is complete.

With a number of answers asked for, one job does it: every shard searches best first and stops at its
own k best, and these are merged by score. Without one, scores are cut into a few bands. A band is one
job with the band's floor as threshold, so early bands prune hard and come back fast; answers of
higher bands are left out of later ones.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row, Window
from pyspark.sql import functions as F

from ranked_align import bounds
from ranked_align.scoring import ScoringScheme
from ranked_align.search.engine import Query
from ranked_align.search.shardlocal import ranked_search


def floors(queries: list[Query], scheme: ScoringScheme, bands: int) -> list[list[Query]]:
    """The queries of each band: thresholds fall from the best possible score to the query's own."""
    out = []
    for k in range(1, bands + 1):
        part = []
        for q in queries:
            top = int(bounds.rest_gain(q.codes, scheme).max())
            floor = top - (top - q.min_score) * k // bands
            part.append(Query(q.query_id, q.codes, max(q.min_score, floor)))
        out.append(part)
    return out


def banded(index: DataFrame, queries: list[Query], scheme: ScoringScheme, bands: int = 4) -> Iterator[DataFrame]:
    """One DataFrame of new answers for each band, the highest scores first; each is final when it comes."""
    before: dict[int, int] = {}
    for part in floors(queries, scheme, bands):
        fresh = [q for q in part if before.get(q.query_id) != q.min_score]
        if not fresh:
            continue
        found = ranked_search(index, fresh, scheme)
        if before:
            done = F.create_map(*[F.lit(x) for k, v in before.items() for x in (k, v)])
            found = found.where(F.col("score") < F.coalesce(done[F.col("query_id")], F.lit(1 << 30)))
        before |= {q.query_id: q.min_score for q in part}
        yield found


def iterate(index: DataFrame, queries: list[Query], scheme: ScoringScheme, k: int | None = None, bands: int = 4) -> Iterator[Row]:
    """Rows query_id, seq_id, score, rank in falling order of score (each query's own order), at most k for each query."""
    if k is not None:
        # At most k rows of each query reach the driver.
        found = page(ranked_search(index, queries, scheme, top_k=k), k).select("query_id", "seq_id", "score", "rank").collect()
        yield from sorted(found, key=lambda r: (r["rank"], r.query_id))
        return
    count: dict[int, int] = {}
    for found in banded(index, queries, scheme, bands):
        for row in found.orderBy(F.desc("score"), "query_id", "seq_id").toLocalIterator():
            count[row.query_id] = count.get(row.query_id, 0) + 1
            yield Row(query_id=row.query_id, seq_id=row.seq_id, score=row.score, rank=count[row.query_id])


def page(hits: DataFrame, k: int, offset: int = 0) -> DataFrame:
    """Rows offset + 1 to offset + k of each query's ranking."""
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "seq_id")
    return hits.withColumn("rank", F.row_number().over(w)).where((F.col("rank") > offset) & (F.col("rank") <= offset + k))
