"""Chance statistics of local alignment scores: E values, thresholds, and the two parameters behind them."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ranked_align.scoring import ScoringScheme


@dataclass(frozen=True)
class ChanceModel:
    """E = k * m * n * exp(-lam * score); h is the relative entropy of aligned pairs."""

    lam: float
    k: float = 0.1
    h: float = 1.0

    def e_value(self, score: float, m: float, n: float) -> float:
        return self.k * m * n * math.exp(-self.lam * score)

    def min_score(self, e: float, m: float, n: float) -> int:
        """Least score whose E value is at most e, at least 1."""
        return max(1, math.ceil((math.log(self.k * m * n) - math.log(e)) / self.lam - 1e-12))

    def edge(self, m: float, n: float) -> float:
        """Expected length of a chance alignment, for edge correction."""
        return max(0.0, math.log(max(self.k * m * n, 1.0)) / self.h)

    def target_e(self, score: float, m: int, n: int, length: int) -> float:
        """E value with the search space m * length scaled to the corpus: longer targets find a score more easily."""
        cut = self.edge(m, n)
        return self.k * max(1.0, m - cut) * max(1.0, length - cut) * math.exp(-self.lam * score)


def fit(freqs: dict[str, float], scheme: ScoringScheme, k: float = 0.1) -> ChanceModel:
    """lambda solves sum p_a p_b exp(lambda s_ab) = 1; defined if the mean score is negative and one is positive."""
    total = sum(freqs.values())
    p = np.array([freqs.get(c, 0.0) / total for c in scheme.alphabet.symbols])
    n = scheme.alphabet.size
    s = scheme.pair[1:n + 1, 1:n + 1].astype(float)
    w = np.outer(p, p)
    live = w > 0
    if (w * s).sum() >= 0 or s[live].max() <= 0:
        raise ValueError("scores need a negative mean and a positive value")
    f = lambda x: (w[live] * np.exp(x * s[live])).sum() - 1
    lo, hi = 0.0, 1.0
    while f(hi) < 0:
        lo, hi = hi, hi * 2
    lo = max(lo, 1e-9)
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
    lam = (lo + hi) / 2
    h = float((w[live] * np.exp(lam * s[live]) * s[live]).sum() * lam)
    return ChanceModel(lam, k, h)


def unit_lambda(p_same: float) -> float:
    """Closed form for scores +1 and -1: p_same is the chance that two symbols agree."""
    return math.log((1 - p_same) / p_same)


def estimate_k(scheme: ScoringScheme, freqs: dict[str, float], model: ChanceModel, length: int = 300, trials: int = 200, seed: int = 5) -> float:
    """K by simulation: the Gumbel mean of best gap-free scores of random pairs, seeded."""
    from ranked_align import kernel
    from ranked_align.scoring import Linear

    scheme = scheme.with_gap(Linear(1000))

    rng = np.random.default_rng(seed)
    p = np.array([freqs.get(c, 0.0) for c in scheme.alphabet.symbols])
    p = p / p.sum()
    codes = np.concatenate([np.append(rng.choice(np.arange(1, len(p) + 1), length, p=p), 0).astype(np.uint8) for _ in range(trials)])
    q = rng.choice(np.arange(1, len(p) + 1), length, p=p).astype(np.uint8)
    best = kernel.full_scores(codes, np.arange(trials) * (length + 1), q, scheme)
    return float(math.exp(model.lam * best.mean() - 0.5772156649) / (length * length))


def min_score_col(e: Column, m: Column, n: Column, model: ChanceModel) -> Column:
    return F.greatest(F.lit(1), F.ceil((F.log(F.lit(model.k) * m * n) - F.log(e)) / model.lam - 1e-12).cast("int"))


def e_value_col(score: Column, m: Column, n: Column, model: ChanceModel) -> Column:
    return F.lit(model.k) * m * n * F.exp(-model.lam * score)
