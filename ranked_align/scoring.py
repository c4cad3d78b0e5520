"""Score matrices with direction-specific skip scores, and gap models."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ranked_align.alphabet import Alphabet


@dataclass(frozen=True)
class Linear:
    """A gap of k symbols scores -k * cost."""

    cost: int

    def __post_init__(self):
        if self.cost < 1:
            raise ValueError("a gap must cost at least 1")


@dataclass(frozen=True)
class Affine:
    """A gap of k symbols scores -open - (k - 1) * extend."""

    open: int
    extend: int

    def __post_init__(self):
        if self.extend < 1 or self.open < self.extend:
            raise ValueError("affine gaps need open >= extend >= 1")


@dataclass(frozen=True, eq=False)
class ScoringScheme:
    """Scores of aligning or skipping symbols.

    pair[a, b] aligns query code a with target code b; skip_query[a] passes over query code a,
    skip_target[b] over target code b. With `affine` the skip vectors are not used.
    """

    alphabet: Alphabet
    pair: np.ndarray
    skip_query: np.ndarray
    skip_target: np.ndarray
    affine: Affine | None = None

    def __post_init__(self):
        n = self.alphabet.size
        if self.affine is None and (self.skip_query[1:n + 2].max() >= 0 or self.skip_target[1:n + 2].max() >= 0):
            raise ValueError("skip scores must be negative")

    def with_gap(self, gap: Linear | Affine) -> ScoringScheme:
        if isinstance(gap, Affine):
            return replace(self, affine=gap)
        n = self.alphabet.size + 2
        return replace(self, affine=None, skip_query=np.full(n, -gap.cost, np.int32), skip_target=np.full(n, -gap.cost, np.int32))

    @property
    def gap_step(self) -> int:
        """Least cost of passing over one more target symbol."""
        return min(self.affine.open, self.affine.extend) if self.affine else int(-self.skip_target[1:self.alphabet.size + 2].max())

    def frame(self, spark: SparkSession) -> DataFrame:
        """(a, b, score) rows for joins."""
        s = self.alphabet.symbols
        return spark.createDataFrame([(a, b, int(self.pair[i, j])) for i, a in enumerate(s, 1) for j, b in enumerate(s, 1)], "a string, b string, score int")

    def sql_values(self) -> str:
        """The pairs as a SQL VALUES list (a, b, score)."""
        s = self.alphabet.symbols
        return ", ".join(f"('{a}', '{b}', {int(self.pair[i, j])})" for i, a in enumerate(s, 1) for j, b in enumerate(s, 1))


def from_matrix(alphabet: Alphabet, scores: np.ndarray, skip_query: int | list[int] = -1, skip_target: int | list[int] = -1) -> ScoringScheme:
    """A scheme from a size x size matrix; symbols outside the alphabet score the matrix's least value."""
    n = alphabet.size
    scores = np.asarray(scores)
    if scores.shape != (n, n):
        raise ValueError(f"the matrix must be {n} x {n}")
    pair = np.full((n + 2, n + 2), int(scores.min()), np.int32)
    pair[1:n + 1, 1:n + 1] = scores

    def vector(x) -> np.ndarray:
        x = np.broadcast_to(np.asarray(x), n)
        return np.concatenate([[x.min()], x, [x.min()]]).astype(np.int32)

    return ScoringScheme(alphabet, pair, vector(skip_query), vector(skip_target))


def unit(alphabet: Alphabet, match: int = 1, mismatch: int = -1, skip: int = -1) -> ScoringScheme:
    n = alphabet.size
    return from_matrix(alphabet, np.where(np.eye(n, dtype=bool), match, mismatch), skip, skip)


def ordinal(alphabet: Alphabet, top: int = 2, skip: int = -2) -> ScoringScheme:
    """Symbols are steps of a scale: top less their distance."""
    k = np.arange(alphabet.size)
    return from_matrix(alphabet, top - np.abs(k[:, None] - k), skip, skip)


def from_rows(alphabet: Alphabet, rows: DataFrame, skip_query: int | list[int] = -1, skip_target: int | list[int] = -1) -> ScoringScheme:
    """A scheme from rows (a, b, score); the rows are at most size squared. A missing pair scores the least given."""
    found = {(r[0], r[1]): r[2] for r in rows.select("a", "b", "score").where(F.col("a").isin(*alphabet.symbols) & F.col("b").isin(*alphabet.symbols)).dropDuplicates(["a", "b"]).collect()}
    if not found:
        raise ValueError("no scores")
    least = min(found.values())
    return from_matrix(alphabet, np.array([[found.get((a, b), least) for b in alphabet.symbols] for a in alphabet.symbols]), skip_query, skip_target)


def log_odds(alphabet: Alphabet, pairs: DataFrame, scale: float = 2.0, skip: int | None = None, pseudo: float = 1.0) -> ScoringScheme:
    """A scheme from aligned symbol pairs (a, b): round(scale * log2(observed / expected)), symmetric.

    Counting is distributed; only the size-squared table of counts reaches the driver.
    """
    n = alphabet.size
    count = np.full((n, n), pseudo)
    place = {c: k for k, c in enumerate(alphabet.symbols)}
    for r in pairs.where(F.col("a").isin(*alphabet.symbols) & F.col("b").isin(*alphabet.symbols)).groupBy("a", "b").count().collect():
        count[place[r[0]], place[r[1]]] += r[2]
    count = (count + count.T) / 2
    joint = count / count.sum()
    single = joint.sum(axis=1)
    scores = np.rint(scale * np.log2(joint / np.outer(single, single))).astype(int)
    scores = np.clip(scores, -17, 17)
    np.fill_diagonal(scores, np.maximum(scores.diagonal(), 1))
    gap = skip if skip is not None else int(min(scores.min(), -1))
    return from_matrix(alphabet, scores, gap, gap)
