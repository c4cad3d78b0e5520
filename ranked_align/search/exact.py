"""Exact substring search by tree descent, and as a range condition on sorted suffix windows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.index.tree import ShardIndex, stored
from ranked_align.search.engine import Query


def find(index: DataFrame, queries: list[Query]) -> DataFrame:
    """query_id, seq_id, pos (0-based) of every occurrence of each query."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                for q in queries:
                    lo, hi = ix.find(q.codes)
                    if hi > lo:
                        yield pa.RecordBatch.from_pydict({"query_id": pa.array([q.query_id] * (hi - lo), pa.int64()), "seq_id": pa.array(ix.seq_ids[ix.seq_of(np.arange(lo, hi))], pa.int64()), "pos": pa.array(ix.pos_of(np.arange(lo, hi)), pa.int32())})

    return index.mapInArrow(run, "query_id bigint, seq_id bigint, pos int")


def find_sorted(suffixes: DataFrame, q: str) -> DataFrame:
    """seq_id, pos of windows that start with q: a range condition that Parquet statistics of sorted files can prune."""
    return suffixes.where((F.col("window") >= q) & F.col("window").startswith(q)).select("seq_id", "pos")


#: Bytes of a passage by which its places are looked up, passages and their bytes that travel with one pass.
ANCHOR, MOST_BYTES = 24, 64 << 20
_POWER = np.uint64(0x9E3779B97F4A7C15)


def _rolling(buf: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hash of every run of `width` bytes."""
    out = buf[:max(0, len(buf) - width + 1)].astype(np.uint64) + np.uint64(1)
    for k in range(1, width):
        out = out * _POWER + (buf[k:k + len(out)].astype(np.uint64) + np.uint64(1))
    return out


def _tables(passages: list[tuple[int, bytes]]) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """(width, sorted hashes of the first bytes, passage numbers) by anchor width."""
    by: dict[int, list[int]] = {}
    for k, (_, text) in enumerate(passages):
        by.setdefault(min(ANCHOR, len(text)), []).append(k)
    out = []
    for width, own in by.items():
        key = np.array([_rolling(np.frombuffer(passages[k][1][:width], np.uint8), width)[0] for k in own])
        order = np.argsort(key, kind="stable")
        out.append((width, key[order], np.array(own)[order]))
    return out


def contains(texts: DataFrame, passages: DataFrame, most_bytes: int = MOST_BYTES) -> DataFrame:
    """item_id, doc_id, pos (1-based, first occurrence) of whole passages inside texts, unfolded.

    texts: doc_id, text; passages: item_id, text. The first bytes of all passages are looked up at every
    place of a text at once, by a rolling hash, and matches are compared in full; work does not grow
    with the number of passages. They travel with the code, at most `most_bytes` in a pass; more take
    more passes.
    """
    spark, out, held, size = texts.sparkSession, None, [], 0
    schema = "item_id bigint, doc_id bigint, pos int"

    def search(part: list[tuple[int, bytes]]) -> DataFrame:
        shared = spark.sparkContext.broadcast(part)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = shared.value
            tables = _tables(known)
            for batch in batches:
                rows = []
                for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                    raw = (text or "").encode()
                    buf = np.frombuffer(raw, np.uint8)
                    for width, key, number in tables:
                        if len(buf) < width:
                            continue
                        h = _rolling(buf, width)
                        at = np.flatnonzero(key[np.minimum(np.searchsorted(key, h), len(key) - 1)] == h)
                        seen = set()
                        for place in at.tolist():
                            lo, hi = np.searchsorted(key, h[place], "left"), np.searchsorted(key, h[place], "right")
                            for k in number[lo:hi].tolist():
                                if k not in seen and raw.startswith(known[k][1], place):
                                    seen.add(k)
                                    rows.append((known[k][0], doc, len(raw[:place].decode()) + 1))
                if rows:
                    item, doc, pos = zip(*rows)
                    yield pa.RecordBatch.from_pydict({"item_id": pa.array(item, pa.int64()), "doc_id": pa.array(doc, pa.int64()), "pos": pa.array(pos, pa.int32())})

        return texts.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)

    for row in passages.where(F.length("text") > 0).select(F.col("item_id").cast("bigint"), "text").toLocalIterator():
        raw = row[1].encode()
        if held and size + len(raw) > most_bytes:
            out = search(held) if out is None else out.unionByName(search(held))
            held, size = [], 0
        held.append((row[0], raw))
        size += len(raw)
    if held:
        out = search(held) if out is None else out.unionByName(search(held))
    return out if out is not None else spark.createDataFrame([], schema)
