"""Which shards of a lexical index a query can need at all.

The top of the tree is searched over the ranges' prefixes, in the tasks and for all queries together:
a shard is read only if some prefix of it keeps a live path for some query. No prefix is left out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align import bounds
from ranked_align.kernel import Stepper
from ranked_align.scoring import ScoringScheme
from ranked_align.search.engine import Query

#: Prefixes and queries that are stepped together.
PREFIXES, QUERIES = 2048, 256


def live(prefixes: list[str], queries: list[Query], scheme: ScoringScheme) -> np.ndarray:
    """True for the prefixes below which some query may still find an answer."""
    able = [q for q in queries if bounds.rest_gain(q.codes, scheme).max() >= q.min_score]
    out = np.zeros(len(prefixes), bool)
    texts = [scheme.alphabet.codes(p) for p in prefixes]
    size = np.array([len(t) for t in texts])
    symbols = np.zeros((len(texts), max(1, size.max(initial=0))), np.int64)
    for k, t in enumerate(texts):
        symbols[k, :len(t)] = t
    for lo in range(0, len(able), QUERIES):
        group = able[lo:lo + QUERIES]
        stepper = Stepper([q.codes.astype(np.int64) for q in group], [bounds.rest_gain(q.codes, scheme) for q in group], [q.min_score for q in group], scheme)
        floor = np.array([q.min_score for q in group])
        for a in range(0, len(prefixes), PREFIXES):
            part = a + np.flatnonzero(~out[a:a + PREFIXES])
            at, qi = np.repeat(part, len(group)), np.tile(np.arange(len(group)), len(part))
            col, best = stepper.start()[:, qi], np.zeros(len(qi), stepper.dtype)
            gap = np.full_like(col, stepper.dead) if scheme.affine else None
            for d in range(symbols.shape[1]):
                over = size[at] <= d  # the whole prefix was read and the path is alive
                out[at[over]] = True
                keep = np.flatnonzero(~over & ~out[at])
                if not len(keep):
                    break
                at, qi = at[keep], qi[keep]
                new, layer, best, bound, *_ = stepper.step(qi, np.zeros(len(qi), np.int64), col[:stepper.m + 1, keep], None if gap is None else gap[:stepper.m + 1, keep], best[keep], symbols[at, d])
                settled = (best >= bound) & (best >= floor[qi])
                out[at[settled]] = True
                more = np.flatnonzero(~settled & (bound >= floor[qi]) & ~out[at])
                at, qi, best, col = at[more], qi[more], best[more], new[:, more]
                gap = None if layer is None else layer[:, more]
            else:
                out[at] = True
    return out


def live_prefixes(prefixes: list[str], query: Query, scheme: ScoringScheme) -> list[str]:
    """The prefixes below which one query may still find an answer."""
    return [p for p, ok in zip(prefixes, live(prefixes, [query], scheme)) if ok]


def route(index: DataFrame, ranges: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """The rows of a lexical index that some query needs; ranges: prefix, shard and parts, as prefix_ranges gives them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(live(batch.column("prefix").to_pylist(), queries, scheme))).select(["shard", "parts"])

    wanted = ranges.select("prefix", "shard", "parts").mapInArrow(run, "shard bigint, parts int")
    shards = wanted.select(F.explode(F.sequence(F.col("shard"), F.col("shard") + F.col("parts") - 1)).alias("shard")).distinct()
    return index.join(shards, "shard", "left_semi")
