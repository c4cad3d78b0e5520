"""Lexical shards: ranges of prefixes with about equal numbers of suffixes, chosen from the content.

What is ranked in one place is the histogram of prefixes; it has at most alphabet^most rows, whatever the corpus.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.index.suffix import enumerate_suffixes

#: Symbols that are counted together in a task.
TOGETHER = 1 << 22


def histogram(sequences: DataFrame, k: int) -> DataFrame:
    """prefix (at most k symbols, k <= 7), cnt; counted in arrays, one row a task and distinct prefix before the shuffle."""
    if not 1 <= k <= 7:
        raise ValueError("prefixes have 1 to 7 symbols")

    def count(texts: list[bytes]) -> pa.RecordBatch:
        codes = np.frombuffer(b"\0".join(texts) + bytes(k), np.uint8).astype(np.uint64)
        n = len(codes) - k
        key, alive = np.zeros(n, np.uint64), np.ones(n, bool)
        for j in range(k):
            c = codes[j:j + n]
            alive &= c != 0
            key = (key << np.uint64(8)) | np.where(alive, c, np.uint64(0))
        key, cnt = np.unique(key[codes[:n] != 0], return_counts=True)
        return pa.RecordBatch.from_pydict({"prefix": pa.array([int(x).to_bytes(k, "big").rstrip(b"\0").decode("latin-1") for x in key], pa.string()), "cnt": pa.array(cnt, pa.int64())})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            for text in batch.column("seq").to_pylist():
                held.append((text or "").encode("latin-1", "replace"))
                size += len(held[-1])
                if size >= TOGETHER:
                    yield count(held)
                    held, size = [], 0
        if held:
            yield count(held)

    parts = sequences.select(F.col("seq").cast("string").alias("seq")).mapInArrow(run, "prefix string, cnt bigint")
    return parts.groupBy("prefix").agg(F.sum("cnt").alias("cnt"))


def adaptive_histogram(sequences: DataFrame, rows: int, k: int = 2, most: int = 6) -> DataFrame:
    """prefix, cnt, where prefixes of over `rows` suffixes are split by longer ones, up to `most` symbols."""
    deep = histogram(sequences, most)
    for size in range(k, most):
        deep = deep.withColumn(f"_{size}", F.sum("cnt").over(Window.partitionBy(F.substring("prefix", 1, size))))
    size = F.coalesce(*[F.when(F.col(f"_{n}") <= rows, n) for n in range(k, most)], F.lit(most))
    return deep.groupBy(F.substring(F.col("prefix"), F.lit(1), size).alias("prefix")).agg(F.sum("cnt").alias("cnt"))


def choose_ranges(counts: DataFrame, rows: int) -> DataFrame:
    """prefix, cnt, shard, parts: consecutive prefixes share a shard until it holds about `rows` suffixes; a prefix heavier
    than that, which `most` symbols could not split, fills `parts` shards from `shard` on."""
    before = F.coalesce(F.sum("cnt").over(Window.orderBy("prefix").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return counts.select("prefix", "cnt", F.floor(before / rows).cast("bigint").alias("shard"), F.ceil(F.col("cnt") / rows).cast("int").alias("parts"))


def fixed_prefix(sequences: DataFrame, k: int, depth: int) -> DataFrame:
    """The plainer technique: suffix windows dealt out by their first k symbols, however many there are."""
    s = enumerate_suffixes(sequences, depth).withColumn("prefix", F.substring("window", 1, k))
    return s.repartition("prefix").sortWithinPartitions("prefix", "window", "seq_id", "pos")


def placed(sequences: DataFrame, ranges: DataFrame, depth: int, k: int, most: int) -> DataFrame:
    """Suffix windows with their shard: that of the one range prefix which they start with, or one of its parts by sequence.

    Ranges are small (alphabet^most rows at most), so the join broadcasts them where they are under the optimiser's
    threshold and windows move once, to their shards.
    """
    s = enumerate_suffixes(sequences, depth)
    sizes = F.array(*[F.substring("window", 1, n) for n in range(k, most + 1)])
    # Windows meet every prefix that they start with; ranges are prefix-free, so one of them is a range.
    keys = s.select("*", F.explode(F.array_distinct(sizes)).alias("prefix"))
    found = keys.join(ranges.select("prefix", "shard", "parts"), "prefix")
    return found.select((F.col("shard") + F.pmod(F.xxhash64("seq_id"), F.col("parts"))).alias("shard"), "seq_id", "pos", "window")
