"""The inexact baseline: fixed-length words of the query found in targets, grown left and right.

A target without a shared word is never looked at, so answers can be missed. Options from the public
literature: neighbourhood words (similar words also seed), two hits on one diagonal, gapped growth in
a band of diagonals around a seed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.operators.full_dp import BLOCK, chunk
from ranked_align.scoring import ScoringScheme
from ranked_align.search.engine import Query
from ranked_align.search.shardlocal import HITS, best_per_sequence


#: Diagonals to either side of a seed that gapped growth fills.
BAND = 8


def _words(q: np.ndarray, w: int, scheme: ScoringScheme, similar: int | None) -> tuple[np.ndarray, np.ndarray]:
    """Word codes of a query and their positions, sorted; with `similar`, also words that score at least that against one.

    Similar words grow symbol by symbol; what the best rest cannot lift to `similar` is cut at once.
    """
    base, n = scheme.alphabet.size + 2, scheme.alphabet.size
    keys, places = [], []
    for i in range(len(q) - w + 1):
        own = q[i:i + w]
        key = np.zeros(1, np.int64)
        for c in own:
            key = key * base + int(c)
        if similar is not None:
            word, score = np.zeros(1, np.int64), np.zeros(1, np.int64)
            best = scheme.pair[own][:, 1:n + 1].max(axis=1)
            for k, c in enumerate(own):
                score = (score[:, None] + scheme.pair[c, 1:n + 1]).reshape(-1)
                word = (word[:, None] * base + np.arange(1, n + 1)).reshape(-1)
                ok = score + best[k + 1:].sum() >= similar
                word, score = word[ok], score[ok]
            key = np.union1d(key, word)
        keys.append(key)
        places.append(np.full(len(key), i))
    key, place = np.concatenate(keys), np.concatenate(places)
    order = np.lexsort((place, key))
    return key[order], place[order]


def _banded(codes: np.ndarray, q: np.ndarray, lo: np.ndarray, hi: np.ndarray, shift: np.ndarray, scheme: ScoringScheme, band: int) -> np.ndarray:
    """Best gapped score on the 2 * band + 1 diagonals around each seed's (target place less query place), inside [lo, hi)."""
    width, n = 2 * band + 1, len(shift)
    dead = -(1 << 28)
    h = np.zeros((width + 1, n), np.int64)  # one row more than the band, always 0 or dead
    f = np.full((width + 1, n), dead, np.int64)
    best = np.zeros(n, np.int64)
    opened, longer = (scheme.affine.open, scheme.affine.extend) if scheme.affine else (0, 0)
    for i in range(len(q)):
        new, down = np.zeros_like(h), np.full_like(f, dead)
        left = np.full(n, dead, np.int64)
        for b in range(width):
            at = i + shift + b - band
            inside = (at >= lo) & (at < hi)
            c = codes[np.clip(at, 0, len(codes) - 1)]
            match = h[b] + scheme.pair[q[i], c]  # the diagonal is the same band row of the query place before
            if scheme.affine:
                up = np.maximum(f[b + 1] - longer, h[b + 1] - opened) if b + 1 < width else np.full(n, dead)
                value = np.maximum(np.maximum(match, up), np.maximum(left, 0))
                down[b] = up
                left = np.where(inside, np.maximum(left - longer, value - opened), dead)
            else:
                up = h[b + 1] + scheme.skip_query[q[i]] if b + 1 < width else np.full(n, dead)
                side = new[b - 1] + scheme.skip_target[c] if b else np.full(n, dead)
                value = np.maximum(np.maximum(match, up), np.maximum(side, 0))
            new[b] = np.where(inside, value, 0)
            np.maximum(best, new[b], out=best)
        h, f = new, down
    return best


def _grow(codes: np.ndarray, q: np.ndarray, t: np.ndarray, i: np.ndarray, side: int, scheme: ScoringScheme, drop: int | None) -> np.ndarray:
    """Most that growing to one side adds for each seed; stops once the running score falls `drop` below its best."""
    # Beyond the query and at end marks nothing scores, so a seed that comes there stops.
    n, never = scheme.alphabet.size + 2, np.iinfo(np.int32).min // 2
    pair = np.full((n + 1, n), never, np.int32)
    pair[:n, 1:] = scheme.pair[:, 1:]
    pair, row = pair.reshape(-1), np.concatenate([[n], q, [n]]) * n
    codes = np.concatenate([np.zeros(1, np.uint8), codes, np.zeros(1, np.uint8)])
    out = np.zeros(len(t), np.int64)
    live, a, b = np.arange(len(t)), i + 1, t + 1
    total, best = np.zeros(len(t), np.int32), np.zeros(len(t), np.int32)
    while len(live):
        a += side
        b += side
        total += pair.take(row.take(a) + codes.take(b))
        np.maximum(best, total, out=best)
        keep = total > never // 2 if drop is None else total >= np.maximum(best - drop, never // 2)
        if not keep.all():
            out[live[~keep]] = best[~keep]
            k = np.flatnonzero(keep)
            live, a, b, total, best = (x.take(k) for x in (live, a, b, total, best))
    return out


def block_words(codes: np.ndarray, w: int, scheme: ScoringScheme) -> tuple[np.ndarray, np.ndarray]:
    """Whole words of a block, sorted, and their places; all queries look their words up in them."""
    base = scheme.alphabet.size + 2
    n = max(0, len(codes) - w + 1)
    word = np.zeros(n, np.int64)
    whole = np.ones(n, bool)
    for k in range(w):
        part = codes[k:k + n].astype(np.int64)
        word = word * base + part
        whole &= part != 0
    at = np.flatnonzero(whole)
    order = np.argsort(word[at], kind="stable")
    return word[at][order], at[order]


def block_hits(codes: np.ndarray, starts: np.ndarray, query: Query, scheme: ScoringScheme, w: int, drop: int | None = None, similar: int | None = None, two_hit: int | None = None, gapped: bool = False, band: int = BAND, words: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Sequence rows and best grown scores in one block of sequences; words: the block's words, if they are there already."""
    q = query.codes.astype(np.int64)
    none = np.zeros(0, np.int64), np.zeros(0, np.int64)
    if len(q) < w or len(codes) < w:
        return none
    word, at = block_words(codes, w, scheme) if words is None else words
    key, place = _words(q, w, scheme, similar)
    lo, n = np.searchsorted(word, key, "left"), np.searchsorted(word, key, "right")
    n -= lo
    if not n.sum():
        return none
    t = at[np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
    i = np.repeat(place, n)
    seq = np.searchsorted(starts, t, "right") - 1
    # One seed for each stretch of equal words on a diagonal: growing from its first word covers the rest.
    order = np.lexsort((t, t - i, seq))
    t, i, seq = t[order], i[order], seq[order]
    same = np.zeros(len(t), bool)
    same[1:] = (seq[1:] == seq[:-1]) & (t[1:] - i[1:] == t[:-1] - i[:-1])
    if two_hit is not None:
        gap = np.zeros(len(t), np.int64)
        gap[1:] = t[1:] - t[:-1]
        keep = same & (gap >= 1) & (gap <= two_hit)
    else:
        gap = np.full(len(t), 1 << 40)
        gap[1:] = np.where(same[1:], t[1:] - t[:-1], 1 << 40)
        keep = (gap != 1) | (similar is not None)  # a similar word may score less than the next one alone
    t, i, seq = t[keep], i[keep], seq[keep]
    if not len(t):
        return none
    own = sum(scheme.pair[q[i + k], codes[t + k]].astype(np.int64) for k in range(w))
    score = own + _grow(codes, q, t + w - 1, i + w - 1, 1, scheme, drop) + _grow(codes, q, t, i, -1, scheme, drop)
    if gapped:
        # Each diagonal of a sequence once, with the band around it.
        order = np.lexsort((t - i, seq))
        head = np.append(True, (np.diff(seq[order]) != 0) | (np.diff((t - i)[order]) != 0))
        one = order[head]
        ends = np.append(starts[1:] - 1, len(codes) - 1)
        found = _banded(codes, q, starts[seq[one]], ends[seq[one]], (t - i)[one], scheme, band)
        score[order] = np.maximum(score[order], found[np.cumsum(head) - 1])
    best = np.full(len(starts), -1, np.int64)
    np.maximum.at(best, seq, score)
    row = np.flatnonzero(best >= query.min_score)
    return row, best[row]


def search(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme, w: int = 4, drop: int | None = None, similar: int | None = None, two_hit: int | None = None, gapped: bool = False) -> DataFrame:
    """query_id, seq_id, score of the sequences that the heuristic finds."""

    def flush(ids: list, texts: list) -> Iterator[pa.RecordBatch]:
        size = np.array([len(t) + 1 for t in texts])
        codes = np.concatenate([x for t in texts for x in (t, np.zeros(1, np.uint8))])
        starts, ids = np.cumsum(size) - size, np.array(ids, np.int64)
        words = block_words(codes, w, scheme)
        for q in queries:
            row, score = block_hits(codes, starts, q, scheme, w, drop, similar, two_hit, gapped, words=words)
            if len(row):
                yield pa.RecordBatch.from_pydict({"query_id": pa.array(np.full(len(row), q.query_id), pa.int64()), "seq_id": pa.array(ids[row]), "score": pa.array(score.astype(np.int32))})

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
    return best_per_sequence(rows.mapInArrow(run, HITS))
