"""The exact baseline: the whole query x target matrix for every sequence, in three forms.

score: Arrow batches, one array operation for a query symbol against a block of sequences.
score_sql: one Catalyst expression, a fold over the target's symbols.
score_rel: cells as rows, a window for each target position.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranked_align import bounds, kernel
from ranked_align.scoring import ScoringScheme
from ranked_align.search.engine import Query
from ranked_align.search.shardlocal import HITS, best_per_sequence
from ranked_align.session import checkpointed

#: Symbols of a block, and of a piece of a longer sequence.
BLOCK, PIECE = 1 << 20, 1 << 16


def chunk(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme, piece: int = PIECE) -> DataFrame:
    """Long sequences in pieces that overlap by the longest possible alignment less one: no alignment is cut."""
    over = max((bounds.depth(q.codes, scheme, q.min_score) for q in queries), default=1)
    step = max(1, piece - over)
    last = F.greatest(F.lit(0), F.ceil((F.length("seq") - piece) / step)).cast("int")
    at = sequences.select("seq_id", "seq", F.explode(F.sequence(F.lit(0), last)).alias("k"))
    return at.select("seq_id", F.when(last == 0, F.col("seq")).otherwise(F.substring(F.col("seq"), F.col("k") * step + 1, F.lit(piece))).alias("seq"))


def score(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme, best: bool = True) -> DataFrame:
    """query_id, seq_id, score of every sequence that reaches the query's threshold."""

    def flush(ids: list, texts: list) -> Iterator[pa.RecordBatch]:
        size = np.array([len(t) + 1 for t in texts])
        codes = np.concatenate([x for t in texts for x in (t, np.zeros(1, np.uint8))])
        starts, ids = np.cumsum(size) - size, np.array(ids, np.int64)
        for q, found in zip(queries, kernel.block_scores(codes, starts, [q.codes for q in queries], scheme)):
            k = np.flatnonzero(found >= q.min_score)
            if len(k):
                yield pa.RecordBatch.from_pydict({"query_id": pa.array(np.full(len(k), q.query_id), pa.int64()), "seq_id": pa.array(ids[k]), "score": pa.array(found[k], pa.int32())})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, texts, total = [], [], 0
        for batch in batches:
            for i, t in zip(batch.column("seq_id").to_pylist(), batch.column("seq").to_pylist()):
                codes = scheme.alphabet.codes(t or "")
                if len(codes):
                    ids.append(i)
                    texts.append(codes)
                    total += len(codes) + 1
                if total >= BLOCK:
                    yield from flush(ids, texts)
                    ids, texts, total = [], [], 0
        if ids:
            yield from flush(ids, texts)

    rows = chunk(sequences.select(F.col("seq_id").cast("bigint").alias("seq_id"), F.col("seq").cast("string").alias("seq")), queries, scheme)
    hits = rows.mapInArrow(run, HITS)
    return best_per_sequence(hits) if best else hits


def cells(sequences: DataFrame, q: np.ndarray, scheme: ScoringScheme) -> DataFrame:
    """seq_id, i, j, g: every cell of the query's matrix with every sequence, places from 1, linear gaps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [scheme.alphabet.codes(t or "") for t in batch.column("seq").to_pylist()]
            size = np.array([len(t) for t in texts], np.int64)
            if not size.sum():
                continue
            codes = np.concatenate([x for t in texts for x in (t, np.zeros(1, np.uint8))])
            own = codes != 0
            ids = pa.array(np.repeat(batch.column("seq_id").to_numpy(), size))
            j = pa.array((np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + 1).astype(np.int32))
            for k, h in enumerate(kernel.columns(codes, q, scheme), 1):
                yield pa.RecordBatch.from_arrays([ids, pa.array(np.full(len(j), k, np.int32)), j, pa.array(h[own])], ["seq_id", "i", "j", "g"])

    return sequences.select(F.col("seq_id").cast("bigint").alias("seq_id"), F.col("seq").cast("string").alias("seq")).mapInArrow(run, "seq_id bigint, i int, j int, g int")


def pair_score(a: Column, b: Column, scheme: ScoringScheme) -> Column:
    """Score of aligning two one-symbol columns: a CASE for match/mismatch schemes, else a literal map."""
    n = scheme.alphabet.size
    part = scheme.pair[1:n + 1, 1:n + 1]
    same, other = set(part.diagonal().tolist()), set(part[~np.eye(n, dtype=bool)].tolist())
    if len(same) == 1 and len(other) <= 1:
        return F.when(a == b, F.lit(same.pop())).otherwise(F.lit(other.pop() if other else int(part.min())))
    s = scheme.alphabet.symbols
    table = F.create_map(*[F.lit(x) for i, p in enumerate(s) for j, q in enumerate(s) for x in (p + q, int(part[i, j]))])
    return F.coalesce(table[F.concat(a, b)], F.lit(int(part.min())))


def pairwise(q: Column, t: Column, scheme: ScoringScheme) -> Column:
    """Best local score of two text columns, one linear gap cost; a fold with the last matrix column as its state."""
    gap = int(-scheme.skip_target[1])
    skip = int(-scheme.skip_query[1])
    chars = lambda c: F.filter(F.split(c, ""), lambda x: x != "")
    query = chars(q)
    first = F.struct(F.transform(query, lambda _: F.lit(0)).alias("col"), F.lit(0).alias("best"))

    def step(state: Column, c: Column) -> Column:
        old = state["col"]
        above = F.concat(F.array(F.lit(0)), old)
        base = F.zip_with(F.zip_with(query, above, lambda a, g: F.when(a.isNotNull(), g + pair_score(a, c, scheme))), old, lambda d, g: F.greatest(F.lit(0), d, g - gap))
        base = F.filter(base, lambda x: x.isNotNull())
        col = F.aggregate(base, F.array().cast("array<int>"), lambda a, b: F.concat(a, F.array(F.when(F.size(a) > 0, F.greatest(b, F.element_at(a, -1) - skip)).otherwise(b))))
        return F.struct(col.alias("col"), F.greatest(state["best"], F.coalesce(F.array_max(col), F.lit(0))).alias("best"))

    return F.aggregate(chars(t), first, step, lambda s: s["best"])


def score_sql(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """The same answers by one expression; the queries are a literal array. Equal texts are aligned once and joined back."""
    items = F.array(*[F.struct(F.lit(q.query_id).cast("bigint").alias("query_id"), F.lit(scheme.alphabet.text(q.codes)).alias("q"), F.lit(q.min_score).alias("floor")) for q in queries])
    folded = sequences.select("seq_id", scheme.alphabet.fold(F.col("seq")).alias("seq"))
    each = folded.select("seq").distinct().select("seq", F.explode(items).alias("x"))
    found = each.select("x.query_id", "seq", pairwise(F.col("x.q"), F.col("seq"), scheme).alias("score"), "x.floor").where("score >= floor")
    return folded.join(found, "seq").select("query_id", "seq_id", "score")


def score_rel(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme, every: int = 8) -> DataFrame:
    """The same answers with cells as rows; for short targets. A checkpoint every few target positions bounds the plan."""
    spark = sequences.sparkSession
    gap, skip = int(-scheme.skip_target[1]), int(-scheme.skip_query[1])
    rows = [(q.query_id, i, c, q.min_score) for q in queries for i, c in enumerate(scheme.alphabet.text(q.codes), 1)]
    cells = F.broadcast(spark.createDataFrame(rows, "query_id bigint, i int, a string, floor int"))
    pair = F.broadcast(scheme.frame(spark).withColumnRenamed("b", "c").withColumnRenamed("score", "s"))
    folded = sequences.select("seq_id", scheme.alphabet.fold(F.col("seq")).alias("seq"))
    longest = folded.agg(F.max(F.length("seq"))).first()[0] or 0
    state = folded.select("seq_id", "seq", F.explode(F.array(*[F.lit(q.query_id).cast("bigint") for q in queries])).alias("query_id")).join(cells, "query_id").withColumn("g", F.lit(0)).withColumn("best", F.lit(0))
    w = Window.partitionBy("query_id", "seq_id").orderBy("i")
    for j in range(1, longest + 1):
        now = state.where(F.length("seq") >= j).withColumn("c", F.substring("seq", j, 1)).join(pair, ["a", "c"])
        now = now.withColumn("x", F.greatest(F.lit(0), F.coalesce(F.lag("g").over(w), F.lit(0)) + F.col("s"), F.col("g") - gap))
        chain = F.max(F.col("x") + skip * F.col("i")).over(w.rowsBetween(Window.unboundedPreceding, 0)) - skip * F.col("i")
        now = now.select("seq_id", "seq", "query_id", "i", "a", "floor", chain.alias("g"), F.greatest("best", chain).alias("best"))
        state = now.unionByName(state.where(F.length("seq") < j))
        if j % every == 0:
            state = checkpointed(state)
    return state.groupBy("query_id", "seq_id").agg(F.max("best").alias("score"), F.max("floor").alias("floor")).where("score >= floor").drop("floor")


def align(hits: DataFrame, sequences: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """hits with q_start, q_end, t_start, t_end (0-based, ends exclusive) and ops; only hits are traced, texts join late."""
    by_id = {q.query_id: q for q in queries}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.to_pylist()
            found = [kernel.traceback(by_id[r["query_id"]].codes, scheme.alphabet.codes(r["seq"]), scheme) for r in rows]
            cols = {k: pa.array([r[k] for r in rows], t) for k, t in (("query_id", pa.int64()), ("seq_id", pa.int64()), ("score", pa.int32()))}
            cols |= {k: pa.array([f[n] for f in found], pa.int32()) for n, k in enumerate(("q_start", "q_end", "t_start", "t_end"), 1)}
            yield pa.RecordBatch.from_pydict(cols | {"ops": pa.array([f[5] for f in found], pa.string())})

    joined = hits.join(sequences.select("seq_id", "seq"), "seq_id").select("query_id", "seq_id", "score", "seq")
    return joined.mapInArrow(run, HITS + ", q_start int, q_end int, t_start int, t_end int, ops string")
