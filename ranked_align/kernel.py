"""Array kernels of local alignment: whole-matrix scoring, one column step of the search, and traceback.

Under a linear gap a chain of skips is a running maximum of (value - cumulated skip scores), so no
kernel loops over cells: the full DP loops over query symbols with a corpus block as one array, the
search steps all open entries at once. Affine gaps use the same trick on the extension cost.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

from ranked_align.bounds import DEAD
from ranked_align.scoring import ScoringScheme

#: Larger than any score of a query in a block; keeps sequences of a block apart.
APART = 1 << 14
#: Symbols of a piece of a long sequence, and rows and bytes of an array where a block is filled together.
PART, ROWS, CELLS = 1 << 11, 800, 1 << 17


@dataclass(frozen=True)
class PruneRules:
    """The three reasons to drop a cell; all off leaves plain enumeration down to the depth bound."""

    nonpositive: bool = True
    no_gain: bool = True
    threshold: bool = True

    @classmethod
    def none(cls) -> PruneRules:
        return cls(False, False, False)


def columns(codes: np.ndarray, q: np.ndarray, scheme: ScoringScheme) -> Iterator[np.ndarray]:
    """Cells of each query symbol against a block of sequences with an end mark (0) after each, linear gaps."""
    n = len(codes)
    pair = scheme.pair.copy()
    pair[:, 0] = DEAD
    h = np.zeros(n, np.int32)
    step = scheme.skip_target[codes].astype(np.int64)
    step[codes == 0] = -APART
    level = np.cumsum(step)
    fits = level[-1] > -(1 << 30)
    level = level.astype(np.int32) if fits else level
    for a in q:
        base = np.zeros(n, np.int32)
        base[1:] = h[:-1]
        base += pair[a][codes]
        np.maximum(base, h + scheme.skip_query[a], out=base)
        np.maximum(base, 0, out=base)
        h = (np.maximum.accumulate(base - level) + level).astype(np.int32)
        h[codes == 0] = 0
        yield h


def full_scores(codes: np.ndarray, starts: np.ndarray, q: np.ndarray, scheme: ScoringScheme) -> np.ndarray:
    """Best local score of q in each sequence. codes: sequences, an end mark (0) after each; starts: their first positions."""
    n = len(codes)
    if not len(starts):
        return np.zeros(0, np.int32)
    best = np.zeros(len(starts), np.int32)
    pair = scheme.pair.copy()
    pair[:, 0] = DEAD
    h = np.zeros(n, np.int32)
    if scheme.affine is None:
        for h in columns(codes, q, scheme):
            np.maximum(best, np.maximum.reduceat(h, starts), out=best)
        return best
    o, e = scheme.affine.open, scheme.affine.extend
    level = np.cumsum(np.where(codes == 0, -APART, -e).astype(np.int64))
    f = np.full(n, DEAD, np.int32)
    for a in q:
        f = np.maximum(f - e, h - o)
        base = np.zeros(n, np.int32)
        base[1:] = h[:-1]
        base += pair[a][codes]
        np.maximum(best, np.maximum.reduceat(np.maximum(base, 0), starts), out=best)
        base = np.maximum(np.maximum(base, f), 0)
        run = np.maximum.accumulate(base - level)
        gap = np.full(n, DEAD, np.int64)
        gap[1:] = run[:-1] + level[:-1] - o
        h = np.maximum(base, gap).astype(np.int32)
        h[codes == 0] = 0
    return best


def block_scores(codes: np.ndarray, starts: np.ndarray, queries: list[np.ndarray], scheme: ScoringScheme) -> Iterator[np.ndarray]:
    """Best local scores of each query in each sequence, as full_scores gives them; all of a block is filled together.

    Under one linear skip score for all target symbols, sequences lie side by side as lanes and the symbols of
    all queries as rows. A step fills one cell of each row in each lane, a query's rows one target symbol behind
    each other, so that what a cell needs is there after the two steps before and no chain of skips is
    left. Scores are bytes where a query's best possible one fits. Long sequences are cut into
    pieces that overlap by the longest alignment that can score, less one symbol.
    """
    gap = np.unique(scheme.skip_target[1:scheme.alphabet.size + 2])
    top = np.array([np.maximum(scheme.pair[q][:, 1:].max(axis=1), 0).sum() if len(q) else 0 for q in queries], np.int64)
    if scheme.affine is not None or len(gap) > 1 or top.max(initial=0) > 32000 or not len(starts):
        for q in queries:
            yield full_scores(codes, starts, q, scheme)
        return
    gap = int(-gap[0])
    over = max((len(q) + int(t) // gap for q, t in zip(queries, top)), default=0)
    size = np.diff(np.append(starts, len(codes))) - 1
    stride = max(PART - over, 3 * over, 1)
    count = np.maximum(1, -(-(size - over) // stride))
    first = np.cumsum(count) - count
    back = np.arange(count.sum()) - np.repeat(first, count)
    begin = np.repeat(starts, count) + back * stride
    length = np.minimum(np.repeat(size, count) - back * stride, stride + over)
    out = [np.zeros(0, np.int32)] * len(queries)
    order = sorted((k for k in range(len(queries)) if len(queries[k])), key=lambda k: (top[k] > 127, len(queries[k])))
    while order:
        # Rows of queries of like length and one type of scores.
        head, rows = order[0], 0
        for n, k in enumerate(order):
            if n and ((top[k] > 127) != (top[head] > 127) or rows + len(queries[k]) >= ROWS and len(queries[k]) > len(queries[head])):
                n -= 1
                break
            rows += len(queries[k]) + 1
        own, order = order[:n + 1], order[n + 1:]
        found = _filled(codes, begin, length, [queries[k] for k in own], scheme, gap, np.int16 if top[head] > 127 else np.int8)
        for k, best in zip(own, found):
            out[k] = np.maximum.reduceat(best, first).astype(np.int32)
    for q, best in zip(queries, out):
        yield best if len(q) else np.zeros(len(starts), np.int32)


def _filled(codes: np.ndarray, begin: np.ndarray, length: np.ndarray, queries: list[np.ndarray], scheme: ScoringScheme, gap: int, t: type) -> np.ndarray:
    """Best scores of queries (rows) in pieces of a block's sequences (columns)."""
    dead, most = np.iinfo(t).min, max(map(len, queries))
    # A row before each query stays at 0: nothing matches there and a skip costs more than any score.
    size = np.array([len(q) + 1 for q in queries])
    heads = np.cumsum(size) - size
    symbol = np.concatenate([x for q in queries for x in (np.zeros(1, np.int64), q.astype(np.int64))])
    lag = np.arange(len(symbol)) - np.repeat(heads, size) - 1
    used, row = np.unique(symbol, return_inverse=True)
    pair = np.maximum(scheme.pair, dead).astype(t)
    pair[0, :] = pair[:, 0] = dead
    price = np.maximum(scheme.skip_query[symbol], dead).astype(t)
    price[heads] = dead
    even = (scheme.skip_query[1:scheme.alphabet.size + 2] == -gap).all()
    lanes = min(len(begin), max(32, CELLS // (np.dtype(t).itemsize * len(symbol)) // 32 * 32))
    best_of = np.zeros((len(queries), len(begin)), t)
    by_length = np.argsort(-length, kind="stable")
    for at in range(0, len(begin), lanes):
        piece = by_length[at:at + lanes]
        width, longest = len(piece), int(length[piece[0]])
        # Target symbols, a row for each place; end marks before and after.
        high = longest + 2 * most
        laid = np.zeros((high, width), np.uint8)
        n = length[piece]
        lane = np.repeat(np.arange(width), n)
        place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        laid[place + most, lane] = codes[begin[piece][lane] + place]
        score = np.empty((len(used) * high, width), t)
        for k, c in enumerate(used):
            np.take(pair[c], laid, out=score[k * high:(k + 1) * high], mode="clip")
        where = row * high + most - np.maximum(lag, 0)
        h, before, match, best = (np.zeros((len(symbol), width), t) for _ in range(4))
        spare, cost = np.empty((len(symbol) - 1, width), t), np.repeat(price[1:], width).reshape(-1, width)
        zero = np.zeros_like(spare)  # an array of zeros is far faster than a scalar
        for _ in range(longest + most - 1):
            score.take(where, axis=0, out=match, mode="clip")
            where += 1
            x = match[1:]
            x += before[:-1]
            if even:
                np.maximum(h[:-1], h[1:], out=spare)
                np.add(spare, cost, out=spare)
            else:
                np.add(h[:-1], cost, out=spare)
                np.maximum(x, spare, out=x)
                np.subtract(h[1:], t(min(gap, -(dead + 1))), out=spare)
            np.maximum(x, spare, out=x)
            np.maximum(x, zero, out=before[1:])
            np.maximum(best[1:], before[1:], out=best[1:])
            h, before = before, h
        best_of[:, piece] = np.maximum.reduceat(best, heads, axis=0)
    return best_of


class Stepper:
    """Column step of the search for a set of queries.

    Most open entries have a few live cells side by side, so columns are kept as windows: row r of a
    block holds query position off + r of every entry, all entries of a block have windows of one
    width, whatever their query's length, and each operation runs along contiguous memory in the
    narrowest integer type that holds the scores. q: codes of each query; rest: rest gains of each;
    min_score: one for each.
    """

    def __init__(self, q: list[np.ndarray], rest: list[np.ndarray], min_score, scheme: ScoringScheme, rules: PruneRules = PruneRules()):
        n, m = len(q), max(map(len, q))
        self.scheme, self.rules, self.m, self.n_codes = scheme, rules, m, scheme.alphabet.size + 2
        worst = max(int(np.abs(scheme.pair[1:, 1:]).max()), int(np.abs(scheme.skip_query).max()), int(np.abs(scheme.skip_target).max()), scheme.affine.open if scheme.affine else 0)
        min_score = np.asarray(min_score)
        self.dtype = t = np.int16 if worst * (m + 2) < 8000 and max(r.max() for r in rest) < 8000 and min_score.max() < 8000 else np.int32
        self.dead = dead = -16384 if t == np.int16 else DEAD
        # Positions beyond a query are dead in every table, so windows may overhang.
        self.pad = pad = 2 * (m + 1)
        pair, tail = np.full((n, pad, self.n_codes), dead, t), np.full((n, pad), dead, t)
        skip, drop = np.zeros((n, pad), t), np.ones(n, t)
        for k, (x, r) in enumerate(zip(q, rest)):
            pair[k, 1:len(x) + 1] = np.maximum(scheme.pair[x], dead)
            tail[k, :len(x) + 1] = r
            skip[k, 1:len(x) + 1] = scheme.skip_query[x]
            # Least that a skipped query symbol takes from value + rest.
            cost = scheme.affine.extend if scheme.affine else -scheme.skip_query[x]
            drop[k] = (r[:-1] - r[1:] + cost).min()
        self.pair, self.rest, self.skip_query, self.drop = pair.reshape(-1), tail.reshape(-1), skip.reshape(-1), drop
        self.even = t(scheme.skip_query[1]) if len(np.unique(scheme.skip_query[1:-1])) == 1 else None
        self.skip_target = scheme.skip_target.astype(t)
        self.floor = min_score.astype(t)
        self.widths = sorted({w for w in (2, 4, 6, 8, 12, 16, 24, 32) if w < m + 1} | {m + 1}) if rules == PruneRules() else [m + 1]

    def start(self) -> np.ndarray:
        """First columns over the full width: 0 where the rest of the query can reach the threshold."""
        rest = self.rest.reshape(-1, self.pad)[:, :self.m + 1]
        return np.where(rest >= self.floor[:, None], 0, self.dead).astype(self.dtype).T.copy()

    def over(self, qi: np.ndarray, best: np.ndarray) -> np.ndarray:
        """Value + rest of a cell must be above this."""
        floor = self.floor[qi] - self.dtype(1)
        if self.rules.threshold and self.rules.no_gain:
            return np.maximum(best, floor)
        return best if self.rules.no_gain else floor if self.rules.threshold else np.full(len(qi), self.dead // 2, self.dtype)

    def step(self, qi: np.ndarray, off: np.ndarray, col: np.ndarray, gap: np.ndarray | None, best: np.ndarray, symbol: np.ndarray):
        """New (col, gap, path best, bound, live cells, first and last live row) after one target symbol each.

        A column is filled whole and pruned afterwards; dead cells stay far below zero meanwhile.
        The arrays have one more row than the block, all dead.
        """
        t, dead, rules, affine = self.dtype, self.dead, self.rules, self.scheme.affine
        width, n = col.shape[0], len(qi)
        at = qi * self.pad + off
        cell = at * self.n_codes + symbol
        new = np.empty((width + 1, n), t)
        new[width] = dead
        rest, total = np.empty((width, n), t), np.empty((width, n), t)
        best = best.astype(t)
        over = self.over(qi, best)
        plain = not (rules.threshold or rules.no_gain)
        skip = self.skip_target[symbol] if affine is None else None
        least = np.full(n, dead, t)  # a maximum with an array is far faster than one with a scalar
        if affine is not None:
            o, e = t(affine.open), t(affine.extend)
            layer = np.empty((width + 1, n), t)
            layer[width] = dead
            run = np.full(n, dead, t)
        for r in range(width):
            x, tail, whole = new[r], rest[r], total[r]
            # All indices are in range, so clipping only spares take() a copy of its output.
            self.rest.take(at, out=tail, mode="clip")
            if r:
                self.pair.take(cell, out=x, mode="clip")
                x += col[r - 1]
            else:
                x[:] = dead
            if affine is None:
                np.maximum(x, col[r] + skip, out=x)
                if r:
                    np.maximum(x, new[r - 1] + (self.even if self.even is not None else self.skip_query[at]), out=x)
            # Deep negatives are kept from running off.
            np.maximum(x, least, out=x)
            np.add(x, tail, out=whole)
            np.maximum(best, x if plain else x & self._mask(whole > over), out=best)
            if affine is not None:
                g = np.maximum(gap[r] - e, col[r] - o)
                np.maximum(g, least, out=g)
                if r:
                    np.maximum(run - e, new[r - 1] - o, out=run)
                    np.maximum(run, least, out=run)
                layer[r] = g
                np.maximum(x, g, out=x)
                np.maximum(x, run, out=x)
                np.add(x, tail, out=whole)
            at += 1
            cell += self.n_codes
        # Row 0 of a query has no cell after the start.
        top = off == 0
        np.putmask(new[0], top, dead)
        np.putmask(total[0], top, dead)
        if affine is not None:
            np.putmask(layer[0], top, dead)
        if rules.no_gain:
            over = np.maximum(over, best)
        bound = np.full(n, dead, t)
        live = np.zeros(n, np.int16)
        # Rows before the last live one and after the first one, so that a maximum finds both.
        after, before = np.zeros(n, np.int16), np.zeros(n, np.int16)
        low = 0 if rules.nonpositive else dead // 2
        for r in range(width):
            ok = self._prune(new[r], total[r], over, low, bound, least)
            live += ok
            if affine is not None:
                ok |= self._prune(layer[r], layer[r] + rest[r], over, low, bound, least)
            mask = self._mask(ok).astype(np.int16, copy=False)
            np.maximum(before, mask & np.int16(r + 1), out=before)
            np.maximum(after, mask & np.int16(width - r), out=after)
        return new, layer if affine is not None else None, best, bound, live, np.int16(width) - after, before - np.int16(1)

    def _mask(self, ok: np.ndarray) -> np.ndarray:
        """All bits where ok, else none."""
        return np.negative(ok.view(np.int8)).astype(self.dtype)

    def _prune(self, value, total, over, low, bound, least) -> np.ndarray:
        ok = total > over
        ok &= value > low
        mask = self._mask(ok)
        gone = ~mask
        gone &= least
        for x in (value, total):
            x &= mask
            x |= gone
        np.maximum(bound, total, out=bound)
        return ok

    def need(self, qi, best, bound, first, last) -> np.ndarray:
        """Window width that the next step of an entry can fill at most: its live rows, one more, and a chain of query skips."""
        drop = self.drop[qi]  # 0 where a symbol that can match nothing is skipped for free
        chain = np.where(drop > 0, np.maximum(0, (bound.astype(np.int32) - self.over(qi, best) - 1) // np.maximum(drop, 1)), self.m)
        return np.maximum(last - first + 2, 1) + chain


def traceback(q: np.ndarray, t: np.ndarray, scheme: ScoringScheme) -> tuple[int, int, int, int, int, str]:
    """Score, query span, target span (ends exclusive) and operations of one best alignment.

    Operations: = same, x replaced, d target symbol skipped, i query symbol skipped. Ties prefer the
    earliest end in the target, then in the query, and aligning before skipping.
    """
    m, n = len(q), len(t)
    affine = scheme.affine
    h = np.zeros((m + 1, n + 1), np.int64)
    e = np.full((m + 1, n + 1), DEAD, np.int64)
    f = np.full((m + 1, n + 1), DEAD, np.int64)
    for j in range(1, n + 1):
        for i in range(1, m + 1):
            if affine:
                e[i, j] = max(e[i, j - 1] - affine.extend, h[i, j - 1] - affine.open)
                f[i, j] = max(f[i - 1, j] - affine.extend, h[i - 1, j] - affine.open)
            else:
                e[i, j] = h[i, j - 1] + scheme.skip_target[t[j - 1]]
                f[i, j] = h[i - 1, j] + scheme.skip_query[q[i - 1]]
            h[i, j] = max(0, h[i - 1, j - 1] + scheme.pair[q[i - 1], t[j - 1]], e[i, j], f[i, j])
    score = int(h.max())
    if score <= 0:
        return 0, 0, 0, 0, 0, ""
    j = int(np.flatnonzero(h.max(axis=0) == score)[0])
    i = int(np.flatnonzero(h[:, j] == score)[0])
    end_i, end_j, ops, layer = i, j, [], "h"
    while i and j and (layer != "h" or h[i, j] > 0):
        if layer == "h":
            if h[i, j] == h[i - 1, j - 1] + scheme.pair[q[i - 1], t[j - 1]]:
                ops.append("=" if q[i - 1] == t[j - 1] else "x")
                i, j = i - 1, j - 1
                continue
            layer = "e" if h[i, j] == e[i, j] else "f"
        if layer == "e":
            opened = not affine or e[i, j] == h[i, j - 1] - affine.open
            ops.append("d")
            j -= 1
        else:
            opened = not affine or f[i, j] == h[i - 1, j] - affine.open
            ops.append("i")
            i -= 1
        if opened:
            layer = "h"
    return score, i, end_i, j, end_j, "".join(reversed(ops))


def matrix(q: np.ndarray, t: np.ndarray, scheme: ScoringScheme) -> np.ndarray:
    """The whole matrix of a pair, m x n, linear gaps; for worked examples."""
    h = np.zeros((len(q) + 1, len(t) + 1), np.int64)
    for i in range(1, len(q) + 1):
        for j in range(1, len(t) + 1):
            h[i, j] = max(0, h[i - 1, j - 1] + scheme.pair[q[i - 1], t[j - 1]], h[i - 1, j] + scheme.skip_query[q[i - 1]], h[i, j - 1] + scheme.skip_target[t[j - 1]])
    return h[1:, 1:]
