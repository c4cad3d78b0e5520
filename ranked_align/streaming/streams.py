"""Streams: standing queries over arriving sequences, a running column for each user, joins in time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ranked_align.index import build
from ranked_align.operators import full_dp
from ranked_align.scoring import ScoringScheme
from ranked_align.search import shardlocal
from ranked_align.search.engine import Query


def read_sequences(spark: SparkSession, path: str, schema: str, files: int = 1) -> DataFrame:
    """Parquet files that arrive in a folder, a few a micro-batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def standing(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """Answers of the queries in each arriving sequence (seq_id, seq); stateless, so any output mode of append works."""
    return full_dp.score(sequences, queries, scheme, best=False)


def once(sequences: DataFrame, key: str, time: str, delay: str) -> DataFrame:
    """Each key once within the watermark, however often it arrives."""
    return sequences.withWatermark(time, delay).dropDuplicatesWithinWatermark([key])


def into_index(sequences: DataFrame, path: str, scheme: ScoringScheme, checkpoint: str):
    """A stream of sequences into a growing index: each micro-batch appends shards numbered by its batch.

    A batch that runs again writes the same folder, so nothing is indexed twice.
    """

    def add(batch: DataFrame, number: int) -> None:
        build.by_sequence(batch, scheme.alphabet).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return sequences.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint)


def search_stream(queries: DataFrame, index: DataFrame, scheme: ScoringScheme, sink, checkpoint: str):
    """A stream of queries (query_id, q, min_score) against a static index; sink(hits, batch number) gets each micro-batch."""

    def answer(batch: DataFrame, number: int) -> None:
        found = shardlocal.queries_of(batch, scheme)
        if found:
            sink(shardlocal.ranked_search(index, found, scheme), number)

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint)


def running_scores(events: DataFrame, query: Query, scheme: ScoringScheme, delay: str = "1 day") -> DataFrame:
    """user_id, best, n: best local score of the query in each user's symbols so far.

    The last matrix column is all the state there is. Symbols are held back until the watermark has
    passed them and then read in order of time and id, so late ones inside the delay change nothing.
    """
    q = query.codes

    def advance(column: np.ndarray, best: int, codes: np.ndarray) -> tuple[np.ndarray, int]:
        level = np.concatenate([[0], np.cumsum(scheme.skip_query[q])])
        for c in codes:
            base = np.maximum(0, np.maximum(column[:-1] + scheme.pair[q, c], column[1:] + scheme.skip_target[c]))
            column = np.maximum.accumulate(np.concatenate([[0], base]) - level) + level
            best = max(best, int(column.max()))
        return column, best

    def fold(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        column, best, n, held = (np.zeros(len(q) + 1, np.int64), 0, 0, [])
        if state.exists:
            stored, best, n, held = state.get
            column, held = np.array(stored), [tuple(h) for h in held]
        for frame in batches:
            held += list(zip(frame["ts"].astype("int64") // 1000 if frame["ts"].dtype.kind != "M" else frame["ts"].values.astype("datetime64[us]").astype("int64"), frame["event_id"].astype("int64"), frame["symbol"]))
        mark = state.getCurrentWatermarkMs() * 1000
        ready = sorted(h for h in held if h[0] <= mark)
        held = [h for h in held if h[0] > mark]
        column, best = advance(column, best, scheme.alphabet.codes("".join(h[2] for h in ready)))
        n += len(ready)
        state.update((column.tolist(), best, n, [(int(a), int(b), c) for a, b, c in held]))
        if held:
            state.setTimeoutTimestamp(max(int(min(h[0] for h in held) // 1000) + 1, state.getCurrentWatermarkMs() + 1))
        if ready:
            yield pd.DataFrame({"user_id": [key[0]], "best": [best], "n": [n]})

    rows = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).select("user_id", "ts", "event_id", F.substring("event_type", 1, 1).alias("symbol"))
    return rows.groupBy("user_id").applyInPandasWithState(
        fold, "user_id bigint, best int, n bigint", "col array<bigint>, best int, n bigint, held array<struct<ts: bigint, event_id: bigint, symbol: string>>", "update", GroupStateTimeout.EventTimeTimeout,
    )


def near_in_time(hits: DataFrame, events: DataFrame, delay: str, within: str) -> DataFrame:
    """Stream-stream interval join: events of a user at most `within` after one of the user's hits (user_id, hit_ts, score)."""
    a = hits.withWatermark("hit_ts", delay).alias("h")
    b = events.withWatermark("ts", delay).alias("e")
    return a.join(b, F.expr(f"h.user_id = e.user_id AND e.ts >= h.hit_ts AND e.ts <= h.hit_ts + INTERVAL {within}")).select("h.user_id", "hit_ts", "score", "ts", "event_type")
