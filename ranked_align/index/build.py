"""Building, storing and reading the sharded index.

by_sequence: each task indexes the sequences of its split; no shuffle. A sequence longer than a shard is
cut into pieces that overlap by the depth of the order; a piece owns the suffixes before the overlap.
by_prefix: suffix windows are dealt out by lexical ranges; a query then reads only the shards that
its live prefixes fall in. Both give the same rows: one row of packed arrays for each shard.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranked_align.alphabet import Alphabet
from ranked_align.index import partition
from ranked_align.index.tree import ShardIndex

SCHEMA = "shard bigint, codes binary, at binary, lcp binary, seq binary, pos binary, seq_ids binary, depth int, n_symbols bigint, n_suffixes bigint, lo_key string, hi_key string, bases binary"
#: Symbols of one shard: its arrays take about 30 bytes a symbol while it is built.
SHARD_SYMBOLS, DEPTH = 2_000_000, 128
#: As many as the offsets of one shard, of 32 bits, can number: for layouts of one text.
ONE_SHARD = (1 << 31) - (1 << 24)


def _row(shard: int, index: ShardIndex, lo: str | None, hi: str | None) -> pa.RecordBatch:
    row = {"shard": shard} | index.pack() | {"n_symbols": int((index.codes != 0).sum()), "n_suffixes": len(index), "lo_key": lo, "hi_key": hi}
    types = {"shard": pa.int64(), "depth": pa.int32(), "n_symbols": pa.int64(), "n_suffixes": pa.int64(), "lo_key": pa.string(), "hi_key": pa.string()}
    return pa.RecordBatch.from_pydict({k: pa.array([row[k]], types.get(k, pa.binary())) for k in (c.split()[0] for c in SCHEMA.split(", "))})


def by_sequence(sequences: DataFrame, alphabet: Alphabet, depth: int = DEPTH, shard_symbols: int = SHARD_SYMBOLS) -> DataFrame:
    """Index rows of sequences (seq_id, seq); a task starts a new shard whenever shard_symbols are together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 24
        total, held = 0, []  # pieces: id, codes, own symbols, first symbol

        def flush() -> pa.RecordBatch:
            nonlocal number, total, held
            ids, texts, own, bases = map(list, zip(*held))
            out = _row(number, ShardIndex.build(texts, ids, depth, own, bases), None, None)
            number, total, held = number + 1, 0, []
            return out

        for batch in batches:
            for i, t in zip(batch.column("seq_id"), batch.column("seq")):
                codes = alphabet.codes(t.as_py() or "")
                for a in range(0, len(codes), shard_symbols):
                    part = codes[a:a + shard_symbols + depth]
                    held.append((i.as_py(), part, min(shard_symbols, len(codes) - a), a))
                    total += len(part)
                    if total >= shard_symbols:
                        yield flush()
        if held:
            yield flush()

    return sequences.select(F.col("seq_id").cast("bigint").alias("seq_id"), F.col("seq").cast("string").alias("seq")).mapInArrow(run, SCHEMA)


def by_number(sequences: DataFrame, alphabet: Alphabet, depth: int = DEPTH) -> DataFrame:
    """Index rows of sequences (seq_id, seq, shard): one shard for each number, its sequences in order of seq_id, however the input is split."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("seq_id")
        texts = [alphabet.codes(t or "") for t in table.column("seq").to_pylist()]
        ids = table.column("seq_id").to_numpy()
        own = [k for k, t in enumerate(texts) if len(t)]
        return pa.Table.from_batches([_row(table.column("shard")[0].as_py(), ShardIndex.build([texts[k] for k in own], ids[own], depth), None, None)])

    rows = sequences.select(F.col("shard").cast("bigint").alias("shard"), F.col("seq_id").cast("bigint").alias("seq_id"), F.col("seq").cast("string").alias("seq"))
    return rows.groupBy("shard").applyInArrow(run, SCHEMA)


def spread(df: DataFrame, bytes_each: int = 1 << 20) -> DataFrame:
    """df as it is if its scan gives enough tasks, else dealt out evenly; a large input is never shuffled."""
    spark = df.sparkSession
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    tasks = size // int(spark._jsparkSession.sessionState().conf().filesMaxPartitionBytes())
    wanted = min(2 * spark.sparkContext.defaultParallelism, max(1, size // bytes_each))
    return df if tasks >= wanted else df.repartition(wanted)


def prefix_ranges(sequences: DataFrame, alphabet: Alphabet, shard_rows: int = 500_000, k: int = 1, most: int = 4) -> DataFrame:
    """prefix, cnt, shard, parts: the lexical ranges of a corpus; kept beside the index for routing."""
    return partition.choose_ranges(partition.adaptive_histogram(_folded(sequences, alphabet), shard_rows, k, most), shard_rows)


def _folded(sequences: DataFrame, alphabet: Alphabet) -> DataFrame:
    return sequences.select(F.col("seq_id").cast("bigint").alias("seq_id"), alphabet.fold(F.col("seq")).alias("seq"))


def by_prefix(sequences: DataFrame, alphabet: Alphabet, depth: int = DEPTH, shard_rows: int = 500_000, k: int = 1, most: int = 4, ranges: DataFrame | None = None) -> DataFrame:
    """Index rows of lexical shards. Windows hold `depth` symbols, so a shard needs no text outside itself."""
    ranges = ranges if ranges is not None else prefix_ranges(sequences, alphabet, shard_rows, k, most)
    dealt = partition.placed(_folded(sequences, alphabet), ranges, depth, k, most)

    def run(table: pa.Table) -> pa.Table:
        texts = table.column("window").to_pylist()
        index = ShardIndex.from_windows([alphabet.codes(w).tobytes() for w in texts], table.column("seq_id").to_numpy(), table.column("pos").to_numpy(), depth)
        return pa.Table.from_batches([_row(table.column("shard")[0].as_py(), index, min(texts)[:most], max(texts)[:most])])

    return dealt.groupBy("shard").applyInArrow(run, SCHEMA)


def write(index: DataFrame, path: str) -> None:
    """Parquet, a folder for each shard, so that a filter on shard prunes files."""
    index.write.mode("overwrite").partitionBy("shard").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    names = [c.split()[0] for c in SCHEMA.split(", ")]
    return spark.read.parquet(path).select(*names)


def space(index: DataFrame) -> DataFrame:
    """component, bytes, bytes_per_symbol of the stored arrays."""
    parts = ["codes", "at", "lcp", "seq", "pos", "seq_ids", "bases"]
    total = index.agg(*[F.sum(F.octet_length(p)).alias(p) for p in parts], F.sum("n_symbols").alias("n"))
    rows = total.select("n", F.explode(F.array(*[F.struct(F.lit(p).alias("component"), F.col(p).cast("bigint").alias("bytes")) for p in parts])).alias("x"))
    each = rows.select("x.component", "x.bytes", (F.col("x.bytes") / F.col("n")).alias("bytes_per_symbol"))
    whole = total.select(F.lit("total").alias("component"), sum(F.col(p) for p in parts).cast("bigint").alias("bytes"), (sum(F.col(p) for p in parts) / F.col("n")).alias("bytes_per_symbol"))
    return each.unionByName(whole)
