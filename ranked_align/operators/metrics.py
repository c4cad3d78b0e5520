"""Cost and accuracy measures, as DataFrames."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.index.tree import ShardIndex, stored
from ranked_align.scoring import ScoringScheme
from ranked_align.search import engine, shardlocal
from ranked_align.search.engine import Counters, Query
from ranked_align.stats import ChanceModel

BLOCK, NODE_BYTES, LEAF_BYTES = 2048, 16, 4
COMPONENTS = ("inner", "leaves", "symbols")


def columns(index: DataFrame, queries: list[Query], scheme: ScoringScheme, n: int) -> DataFrame:
    """query_id, m, columns, live_cells, share: columns filled against the full matrix's n."""
    return shardlocal.counted(index, queries, scheme).withColumn("share", F.col("columns") / F.lit(n))


def symbol_counts(sequences: DataFrame) -> DataFrame:
    """symbol, cnt of every batch of sequences (seq_id, seq); to be summed up."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = "".join(t for t in batch.column("seq").to_pylist() if t)
            total = np.bincount(np.frombuffer(text.encode("utf-32-le"), np.uint32))
            own = np.flatnonzero(total)
            yield pa.RecordBatch.from_pydict({"symbol": pa.array([chr(c) for c in own], pa.string()), "cnt": pa.array(total[own], pa.int64())})

    return sequences.select("seq").mapInArrow(run, "symbol string, cnt bigint")


def by_length(measured: DataFrame) -> DataFrame:
    """m, n_queries, mean, deviation, quartiles and worst share of columns by query length."""
    quartiles = F.percentile_approx("share", [0.25, 0.5, 0.75], 10_000)
    return measured.groupBy("m").agg(
        F.count("*").alias("n_queries"), F.avg("share").alias("mean_share"), F.coalesce(F.stddev("share"), F.lit(0.0)).alias("sd_share"),
        quartiles.alias("quartiles"), F.max("share").alias("worst_share"), F.avg("live_cells").alias("mean_live_cells"))


def time_by_length(run_log: DataFrame) -> DataFrame:
    """engine, m, n_queries, mean_s from rows (engine, query_id, m, s)."""
    return run_log.groupBy("engine", "m").agg(F.count("*").alias("n_queries"), F.avg("s").alias("mean_s"))


def extra_pct(exact: DataFrame, other: DataFrame) -> DataFrame:
    """query_id, exact, other, extra_pct of two sets of answers; null where the other finds none."""
    a = exact.groupBy("query_id").agg(F.count("*").alias("exact"))
    b = other.groupBy("query_id").agg(F.count("*").alias("other"))
    both = a.join(b, "query_id", "full_outer").select("query_id", F.coalesce("exact", F.lit(0)).cast("bigint").alias("exact"), F.coalesce("other", F.lit(0)).cast("bigint").alias("other"))
    return both.withColumn("extra_pct", F.when(F.col("other") > 0, 100.0 * (F.col("exact") - F.col("other")) / F.col("other")))


def missed(exact: DataFrame, other: DataFrame) -> DataFrame:
    """Answers that the other search lacks."""
    return exact.join(other, ["query_id", "seq_id"], "left_anti")


def sweep_e(index: DataFrame, queries: list[Query], scheme: ScoringScheme, model: ChanceModel, n: int, es: list[float]) -> DataFrame:
    """e, query_id, m, min_score, hits, columns for each E value.

    One search of each query at its lowest threshold answers all of them. Its answers hold every sequence's best score. And
    a cell whose value and rest reach a higher threshold has the same value under it, since all before it reach that too, and
    no path's best below the threshold can drop it. So the columns of a threshold are those filled below nodes whose
    bound reaches it.
    """
    spark = index.sparkSession
    wanted = [(k, float(e), q.query_id, len(q.codes), model.min_score(e, len(q.codes), n)) for e in es for k, q in enumerate(queries)]
    lowest: dict[int, int] = {}
    for k, *_, low in wanted:
        lowest[k] = min(low, lowest.get(k, low))
    together = [Query(k, queries[k].codes, low) for k, low in lowest.items()]
    if len(together) > shardlocal.MOST_QUERIES:
        raise ValueError(f"over {shardlocal.MOST_QUERIES} queries; sweep them in slices")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                c = Counters(by_bound={})
                job, seq, score = engine.hits(ShardIndex.unpack(row), together, scheme, counters=c)
                none = pa.nulls(len(job), pa.int64())
                yield pa.RecordBatch.from_pydict({"job": pa.array(job, pa.int64()), "seq_id": pa.array(seq, pa.int64()), "bound": none, "score": pa.array(score, pa.int64()), "columns": none})
                at, filled = list(c.by_bound), list(c.by_bound.values())
                none = pa.nulls(len(at), pa.int64())
                yield pa.RecordBatch.from_pydict({"job": pa.array([i for i, _ in at], pa.int64()), "seq_id": none, "bound": pa.array([v for _, v in at], pa.int64()), "score": none, "columns": pa.array(filled, pa.int64())})

    # A sequence in pieces may answer in several shards; rows without a sequence hold columns.
    each = index.mapInArrow(run, "job bigint, seq_id bigint, bound bigint, score bigint, columns bigint")
    each = each.groupBy("job", "seq_id", "bound").agg(F.max("score").alias("score"), F.sum("columns").alias("columns"))
    done = each.groupBy("job", F.coalesce("score", "bound").alias("reached")).agg(F.count("seq_id").alias("hits"), F.sum("columns").alias("columns"))
    rows = spark.createDataFrame(wanted, "job bigint, e double, query_id bigint, m int, min_score int").join(done, "job", "left")
    total = lambda c: F.sum(F.when(F.col("reached") >= F.col("min_score"), F.col(c)).otherwise(0)).cast("bigint").alias(c)
    return rows.groupBy("job", "e", "query_id", "m", "min_score").agg(total("hits"), F.coalesce(total("columns"), F.lit(0)).cast("bigint").alias("columns")).drop("job")


def page_log(ix: ShardIndex, queries: list[Query], scheme: ScoringScheme, clustered: bool = False) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Query id, components and blocks: every block of a shard that the best-first search asks for, in order.

    Inner nodes take 16 bytes in level order, leaves 4 bytes by position (clustered: by parent), symbols 1 byte.
    component: 0 inner nodes, 1 leaves, 2 symbols (COMPONENTS).
    """
    if not len(ix):
        return
    n, tree = len(ix) + 1, ix.node_arrays()
    leaf = tree["is_leaf"]
    key = tree["lo"] * n + tree["hi"]
    slot = np.where(leaf, np.cumsum(leaf) - 1 if clustered else np.asarray(ix.at, np.int64)[np.minimum(tree["lo"], len(ix) - 1)], np.cumsum(~leaf) - 1)
    block = slot * np.where(leaf, LEAF_BYTES, NODE_BYTES) // BLOCK
    order = np.argsort(key, kind="stable")  # a node with one child shares its interval: the upper one counts
    key, leaf, block = key[order], leaf[order], block[order]
    for q in queries:
        c = Counters(pages=[])
        for _ in engine.settle(ix, [q], scheme, "best", counters=c):
            pass
        if not c.pages:
            continue
        lo, hi, depth = (np.concatenate([p[k] for p in c.pages]).astype(np.int64) for k in (1, 2, 3))
        at = np.minimum(np.searchsorted(key, lo * n + hi), len(key) - 1)
        node = key[at] == lo * n + hi
        # A node is asked for before the symbol that its path reads next.
        ask = np.stack([np.where(leaf[at], 1, 0), np.full(len(lo), 2)], axis=1)
        where = np.stack([block[at], (np.asarray(ix.at, np.int64)[lo] + depth) // BLOCK], axis=1)
        keep = np.stack([node, np.ones(len(lo), bool)], axis=1).reshape(-1)
        yield q.query_id, ask.reshape(-1)[keep], where.reshape(-1)[keep]


def clock_misses(blocks: list[int], n_blocks: int, pool: int) -> list[int]:
    """The requests (block numbers below n_blocks) that miss in a pool of `pool` blocks under clock replacement."""
    size = max(1, pool)
    place, slots, used = [-1] * n_blocks, [-1] * size, [False] * size
    hand, missed = 0, []
    for k in blocks:
        at = place[k]
        if at >= 0:
            used[at] = True
            continue
        missed.append(k)
        while used[hand]:
            used[hand] = False
            hand = hand + 1 if hand + 1 < size else 0
        if slots[hand] >= 0:
            place[slots[hand]] = -1
        slots[hand], place[k], used[hand] = k, hand, True
        hand = hand + 1 if hand + 1 < size else 0
    return missed


def simulate_clock(requests: Iterator[tuple[object, int]], pool: int) -> dict[object, list[int]]:
    """Requests and hits by component in a pool of `pool` blocks under clock replacement."""
    number: dict[tuple[object, int], int] = {}
    out: dict[object, list[int]] = {}
    blocks = []
    for key in requests:
        blocks.append(number.setdefault(key, len(number)))
        count = out.setdefault(key[0], [0, 0])
        count[0] += 1
        count[1] += 1
    names = list(number)
    for k in clock_misses(blocks, len(names), pool):
        out[names[k][0]][1] -= 1
    return out


def clock_hits(index: DataFrame, queries: list[Query], scheme: ScoringScheme, parts: tuple[int, ...]) -> DataFrame:
    """part, pool_blocks, component, requests, hits, ratio: for each part, pools of 1/part of the blocks of the index.

    A shard is searched in one task and has a pool of its own there, of 1/part of its blocks; sizes and counts are
    summed over shards. Logs stay in the tasks.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                blocks = max(16, (len(ix.codes) + (LEAF_BYTES + NODE_BYTES) * len(ix)) // BLOCK)
                logs = list(page_log(ix, queries, scheme))
                ask, where = (np.concatenate([np.zeros(0, np.int64), *(x[k] for x in logs)]) for k in (1, 2))
                # Repeated requests of one block in a row are hits in every pool.
                new = np.ones(len(ask), bool)
                new[1:] = (ask[1:] != ask[:-1]) | (where[1:] != where[:-1])
                kinds = len(COMPONENTS)
                asked = np.bincount(ask.astype(np.int64), minlength=kinds).tolist()
                keys, number = np.unique(where[new].astype(np.int64) * kinds + ask[new].astype(np.int64), return_inverse=True)
                requests = number.tolist()
                for part in parts:
                    pool = max(1, blocks // part)
                    missed = np.bincount(keys[np.array(clock_misses(requests, len(keys), pool), np.int64)] % kinds, minlength=kinds).tolist()
                    for r, m, name in zip(asked, missed, COMPONENTS):
                        yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "pool_blocks": pa.array([pool], pa.int64()), "component": pa.array([name]), "requests": pa.array([r], pa.int64()), "hits": pa.array([r - m], pa.int64())})

    each = index.mapInArrow(run, "part int, pool_blocks bigint, component string, requests bigint, hits bigint")
    total = each.groupBy("part", "component").agg(*[F.sum(c).alias(c) for c in ("pool_blocks", "requests", "hits")])
    return total.where("requests > 0").select("part", "pool_blocks", "component", "requests", "hits", (F.col("hits") / F.col("requests")).alias("ratio"))


def pool_sweep(index: DataFrame, queries: list[Query], scheme: ScoringScheme, parts: tuple[int, ...] = (16, 8, 4, 2, 1), miss_cost: float = 30.0) -> DataFrame:
    """pool_blocks, part, est_cost, vs_full: modelled cost of a request is 1, of a miss miss_cost more; vs_full compares with the whole index in the pool."""
    hits = clock_hits(index, queries, scheme, parts).groupBy("pool_blocks", "part").agg(F.sum("requests").alias("r"), F.sum("hits").alias("h"))
    cost = hits.select("pool_blocks", "part", (F.col("r") + miss_cost * (F.col("r") - F.col("h"))).alias("est_cost"))
    # Few rows, one for each part; a window spares a second search.
    full = F.max(F.when(F.col("part") == 1, F.col("est_cost"))).over(Window.partitionBy())
    return cost.select("pool_blocks", "part", "est_cost", (F.col("est_cost") / full).alias("vs_full"))


def emission(index: DataFrame, query: Query, scheme: ScoringScheme, bands: int = 4, marks: tuple[int, ...] = (1, 10, 40, 100)) -> DataFrame:
    """rank, score, elapsed_s of the marked answers and the last one of one query, as they come out of the band loop."""
    from ranked_align.search import online

    began, rows, last = time.time(), [], None
    for row in online.iterate(index, [query], scheme, None, bands):
        last = (query.query_id, row["rank"], row["score"], time.time() - began)
        if row["rank"] in marks:
            rows.append(last)
    if last and last not in rows:
        rows.append(last)
    return index.sparkSession.createDataFrame(rows, "query_id bigint, rank int, score int, elapsed_s double")


def answering(hits: DataFrame, rsd: float = 0.02) -> DataFrame:
    """query_id, n_seqs, n_seqs_approx: sequences that answer each query, counted and estimated."""
    return hits.groupBy("query_id").agg(F.count_distinct("seq_id").alias("n_seqs"), F.approx_count_distinct("seq_id", rsd).alias("n_seqs_approx"))


def differing(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: answers that only one of two searches has (0 if they agree) and whether there are any at all."""
    # Both searches run once: rows of the one count up, of the other down.
    keys = ["query_id", "seq_id", "score"]
    both = a.select(*keys, F.lit(1).alias("n"), F.lit(1).alias("own")).unionByName(b.select(*keys, F.lit(-1).alias("n"), F.lit(0).alias("own")))
    each = both.groupBy(*keys).agg(F.sum("n").alias("n"), F.max("own").alias("own"))
    return each.agg(F.coalesce(F.sum(F.abs("n")), F.lit(0)).cast("bigint").alias("differing"), F.coalesce(F.max("own") > 0, F.lit(False)).alias("some"))


def same_hits(a: DataFrame, b: DataFrame) -> DataFrame:
    """Answers that only one of two searches has; empty if they agree."""
    cols = ["query_id", "seq_id", "score"]
    return a.select(*cols).exceptAll(b.select(*cols)).unionByName(b.select(*cols).exceptAll(a.select(*cols)))


def unsorted(hits: DataFrame) -> DataFrame:
    """Rows of a ranking (query_id, score, rank) whose score is above the one before; empty if the order holds."""
    w = Window.partitionBy("query_id").orderBy("rank")
    return hits.withColumn("_before", F.lag("score").over(w)).where(F.col("score") > F.col("_before")).drop("_before")


def timed(action: Callable[[], object]) -> tuple[float, object]:
    began = time.time()
    out = action()
    return time.time() - began, out
