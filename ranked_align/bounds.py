"""What the rest of a query can still add: the admissible bound of the search, its start, and its depth."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ranked_align.scoring import ScoringScheme

DEAD = -(1 << 24)


def best_gains(q: np.ndarray, scheme: ScoringScheme) -> np.ndarray:
    """Most that each query symbol can add: its best pairing, or its skip score."""
    n = scheme.alphabet.size
    skip = np.full(len(q), -scheme.affine.extend) if scheme.affine else scheme.skip_query[q]
    return np.maximum(scheme.pair[q][:, 1:n + 1].max(axis=1), skip)


def rest_gain(q: np.ndarray, scheme: ScoringScheme) -> np.ndarray:
    """rest[i]: most that symbols after position i can add; m + 1 values, never below 0."""
    if not len(q):
        raise ValueError("empty query")
    out = np.zeros(len(q) + 1, np.int32)
    for i in range(len(q) - 1, -1, -1):
        out[i] = max(0, out[i + 1] + best_gains(q[i:i + 1], scheme)[0])
    return out


def rest_gain_col(q: Column, scheme: ScoringScheme) -> Column:
    """The same as an ARRAY<INT> expression over a text column; no UDF."""
    gains = best_gains(np.arange(1, scheme.alphabet.size + 1), scheme)
    table = F.create_map(*[F.lit(x) for c, g in zip(scheme.alphabet.symbols, gains) for x in (c, int(g))])
    chars = F.reverse(F.filter(F.split(q, ""), lambda c: c != ""))
    fold = F.aggregate(chars, F.array(F.lit(0)), lambda a, c: F.concat(F.array(F.greatest(F.lit(0), a[0] + table[c])), a))
    return fold


def check(min_score: int) -> None:
    if min_score < 1:
        raise ValueError("min_score must be 1 or more")


def seed(q: np.ndarray, scheme: ScoringScheme, min_score: int) -> np.ndarray | None:
    """First column: 0 where the rest can reach the threshold, else dead; None if nothing can."""
    check(min_score)
    rest = rest_gain(q, scheme)
    col = np.where(rest >= min_score, 0, DEAD).astype(np.int32)
    return col if (col == 0).any() else None


def depth(q: np.ndarray, scheme: ScoringScheme, min_score: int) -> int:
    """Longest path that can stay alive: the query's symbols and the target symbols its gains can pay for."""
    top = int(rest_gain(q, scheme).max())
    return len(q) + max(0, (top - max(1, min_score)) // scheme.gap_step)
