"""Search of one shard: dynamic programming down the tree with bounds, in array batches.

The set of columns filled does not depend on the order of expansion, since every pruning test reads
only the path's own values. So open entries are expanded in batches: all of them (level), the ones
of the largest bound (best, for sorted output and early stop) or the deepest (depth).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np

from ranked_align import bounds
from ranked_align.index.tree import ShardIndex
from ranked_align.kernel import PruneRules, Stepper
from ranked_align.scoring import ScoringScheme

BATCH, TOGETHER = 1 << 15, 512
#: Queries whose best answers are searched together, bounds that they go down at once, and a distance beyond all bounds.
RANKED, BAND, FAR = 128, 4, 1 << 30


@dataclass
class Query:
    """A query with its threshold; codes as in the index's alphabet."""

    query_id: int
    codes: np.ndarray
    min_score: int


@dataclass
class Counters:
    columns: dict[int, int] = field(default_factory=dict)
    live: dict[int, int] = field(default_factory=dict)
    pages: list | None = None  # a list keeps every interval that is visited
    by_bound: dict[tuple[int, int], int] | None = None  # a dict keeps the columns by query and bound of the node above

    def add(self, ids: np.ndarray, live: np.ndarray, above: np.ndarray) -> None:
        if self.by_bound is not None:
            for k, n in zip(*(x.tolist() for x in np.unique((ids.astype(np.int64) << 32) + above, return_counts=True))):
                at = k >> 32, k & 0xFFFFFFFF
                self.by_bound[at] = self.by_bound.get(at, 0) + n
        for store, w in ((self.columns, None), (self.live, live)):
            total = np.bincount(ids, weights=w)
            for k in np.flatnonzero(np.bincount(ids)):
                store[int(k)] = store.get(int(k), 0) + int(total[k])


class _Entries:
    """Open entries with windows of one width: query row, interval, depth, window offset, column (and gap layer), path best, bound."""

    names = ("qi", "lo", "hi", "depth", "off", "col", "gap", "best", "bound")

    def __init__(self, **arrays):
        self.__dict__.update(arrays)

    def __len__(self):
        return len(self.qi)

    @property
    def width(self) -> int:
        return self.col.shape[0]

    def take(self, which) -> _Entries:
        """Entries at these places; a slice gives views."""
        if isinstance(which, slice):
            return _Entries(**{k: None if (v := getattr(self, k)) is None else v[..., which] for k in self.names})
        return _Entries(**{k: None if (v := getattr(self, k)) is None else v.take(which, axis=-1) for k in self.names})

    @staticmethod
    def join(parts: list[_Entries]) -> list[_Entries]:
        """Blocks of equal width put together."""
        by: dict[int, list[_Entries]] = {}
        for p in parts:
            by.setdefault(p.width, []).append(p)
        return [
            own[0] if len(own) == 1 else _Entries(**{k: None if getattr(own[0], k) is None else np.concatenate([getattr(p, k) for p in own], axis=-1) for k in _Entries.names})
            for own in by.values()
        ]


class _Open:
    """Entries that wait for their expansion, and which of them go next.

    level: the newest; best: those of the largest bound of their query, measured from the best that the query can
    score, so that all queries go down together, `band` bounds at once; depth: the deepest. `wanted` switches queries off.
    """

    def __init__(self, schedule: str, first: _Entries, wanted: np.ndarray, band: int = 1):
        if schedule not in ("level", "best", "depth"):
            raise ValueError("schedule is level, best or depth")
        self.schedule, self.wanted, self.band, self.most, self.less = schedule, wanted, band, first.bound.astype(np.int64), 0
        # best: entries of the current bounds, and the others by width; widths go in the order in which they came to wait.
        self.now, self.later, self.order = [first], {}, [first.width]

    def __bool__(self) -> bool:
        return bool(self.now or self.later)

    def _sort(self, b: _Entries) -> None:
        hot = self.most[b.qi] - b.bound < self.less + self.band
        if hot.all():
            self.now.append(b)
            return
        if hot.any():
            self.now.append(b.take(np.flatnonzero(hot)))
            b = b.take(np.flatnonzero(~hot))
        self.later.setdefault(b.width, []).append(b)

    def put(self, blocks: list[_Entries]) -> None:
        if self.schedule != "best":
            self.now += blocks
            return
        for b in blocks:
            if b.width not in self.order:
                self.order.append(b.width)
            self._sort(b)
        if not self.now and self.later:
            waiting = [x for own in self.later.values() for x in _Entries.join(own)]
            if not self.wanted.all():
                waiting = [x.take(np.flatnonzero(self.wanted[x.qi])) for x in waiting]
                waiting = [x for x in waiting if len(x)]
            self.later = {}
            self.less = min((int((self.most[x.qi] - x.bound).min()) for x in waiting), default=self.less)
            for x in waiting:
                self._sort(x)

    def pick(self) -> list[_Entries]:
        """The blocks to expand now, at most BATCH entries each."""
        if self.schedule == "level":
            # The newest entries are the deepest; at most BATCH of each width go first, which bounds the number of open ones.
            now, rest, size = [], [], {}
            for b in reversed(self.now):
                room = BATCH - size.get(b.width, 0)
                size[b.width] = size.get(b.width, 0) + len(b)
                if room >= len(b):
                    now.append(b)
                    continue
                if room > 0:
                    now.append(b.take(slice(len(b) - room, None)))
                rest.append(b.take(slice(len(b) - max(room, 0))))
            self.now = rest[::-1]
            return _Entries.join(now)
        # depth: children of one step are all one deeper, so all that wait are equally deep.
        blocks, self.now = _Entries.join(self.now), []
        if self.schedule == "best":
            blocks.sort(key=lambda b: self.order.index(b.width))
            self.order = [w for w in self.order if w in self.later]
        return [b if len(b) <= BATCH else b.take(slice(k, k + BATCH)) for b in blocks for k in range(0, len(b), BATCH)]


def _window(stepper: Stepper, k: np.ndarray, first: np.ndarray, last: np.ndarray, new: np.ndarray, layer: np.ndarray | None, **rest) -> list[_Entries]:
    """Entries k of a step, each cut to its live rows, in blocks of the least width that the next step needs."""
    qi, off = rest["qi"], rest["off"]
    need = stepper.need(qi[k], rest["best"][k], rest["bound"][k], first[k], last[k])
    widths = np.array(stepper.widths)
    kind = np.minimum(np.searchsorted(widths, need), len(widths) - 1)
    out, height, n = [], new.shape[0] - 1, new.shape[1]
    for c in np.unique(kind):
        own = k[kind == c]
        w = int(widths[c])
        whole = w == stepper.m + 1
        base = np.zeros(len(own), np.int64) - off[own] if whole else first[own].astype(np.int64)
        # Rows outside the step's block read its last row, which is dead.
        place, end = base * n + own, height * n + own
        cut = [None if source is None else np.empty((w, len(own)), new.dtype) for source in (new, layer)]
        for r in range(w):
            row = np.minimum(place, end)
            if whole:
                np.copyto(row, end, where=base + r < 0)
            for source, part in zip((new, layer), cut):
                if source is not None:
                    source.reshape(-1).take(row, out=part[r], mode="clip")
            place += n
        out.append(_Entries(col=cut[0], gap=cut[1], **{x: (v[own] if x != "off" else (v[own] + base)) for x, v in rest.items()}))
    return out


def _groups(queries: list[Query], scheme: ScoringScheme, index: ShardIndex) -> Iterator[list[Query]]:
    """Queries that can reach their threshold at all, by length, TOGETHER at a time."""
    able = []
    for q in queries:
        bounds.check(q.min_score)
        if bounds.rest_gain(q.codes, scheme).max() < q.min_score:
            continue
        if bounds.depth(q.codes, scheme, q.min_score) + 1 > index.depth:
            raise ValueError(f"query {q.query_id} may need {bounds.depth(q.codes, scheme, q.min_score) + 1} symbols; the index is ordered to {index.depth}")
        able.append(q)
    able.sort(key=lambda q: (len(q.codes), q.query_id))
    for k in range(0, len(able), TOGETHER):
        yield able[k:k + TOGETHER]


def settle(index: ShardIndex, queries: list[Query], scheme: ScoringScheme, schedule: str = "level", rules: PruneRules = PruneRules(), counters: Counters | None = None, depth_limit: bool = True, wanted: np.ndarray | None = None, band: int = 1) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, int]]:
    """Settled intervals (query row ids, lo, hi, score) and how far below its query's best possible score every open bound is.

    With schedule "best", entries of the largest bound go first, so settled scores above the best possible one less
    the last value are final. A caller may clear `wanted`, by query id, to end the search for a query.
    """
    if not len(index):
        return
    for group in _groups(queries, scheme, index):
        rest = [bounds.rest_gain(x.codes, scheme) for x in group]
        floor = np.array([x.min_score for x in group])
        ids = np.array([x.query_id for x in group])
        deep = np.array([bounds.depth(x.codes, scheme, x.min_score) for x in group]) + 1
        stepper = Stepper([x.codes.astype(np.int64) for x in group], rest, floor, scheme, rules)
        n = len(group)
        start = stepper.start()
        gap = np.full_like(start, stepper.dead) if scheme.affine else None
        first = _Entries(qi=np.arange(n), lo=np.zeros(n, np.int64), hi=np.full(n, len(index), np.int64), depth=np.zeros(n, np.int64), off=np.zeros(n, np.int64), col=start, gap=gap, best=np.zeros(n, stepper.dtype), bound=np.array([r.max() for r in rest], stepper.dtype))
        asked = np.ones(n, bool)
        todo = _Open(schedule, first, asked, band)
        dead = stepper.dead
        while todo:
            if wanted is not None:
                asked[:] = wanted[ids]
            done, opened = [], []
            for now in todo.pick():
                if not asked.all():
                    now = now.take(np.flatnonzero(asked[now.qi]))
                if not len(now):
                    continue
                parent, lo, hi, symbol = index.children(now.lo, now.hi, now.depth)
                over = symbol == 0
                qi, best = now.qi[parent], now.best[parent]
                if counters is not None and counters.pages is not None:
                    counters.pages.append((ids[qi], lo, hi, now.depth[parent], symbol))
                if over.any():
                    done.append((qi[over], lo[over], hi[over], best[over]))
                    k = np.flatnonzero(~over)
                    parent, qi, lo, hi, symbol, best = parent[k], qi[k], lo[k], hi[k], symbol[k], best[k]
                if not len(qi):
                    continue
                off, depth = now.off[parent], now.depth[parent] + 1
                new, layer, best, bound, live, first, last = stepper.step(qi, off, now.col.take(parent, axis=1), None if now.gap is None else now.gap.take(parent, axis=1), best, symbol.astype(np.int64))
                if counters is not None:
                    counters.add(ids[qi], live, now.bound[parent])
                low = floor[qi]
                if rules == PruneRules.none():
                    settled = (depth >= deep[qi]) | (bound <= dead // 2)
                    open_ = ~settled
                else:
                    settled = (best >= bound) & (best >= low)
                    open_ = ~settled & (bound >= low) if rules.threshold else ~settled & (bound > dead // 2)
                    deeper = depth < deep[qi]
                    settled |= open_ & ~deeper
                    open_ &= deeper
                done.append((qi[settled], lo[settled], hi[settled], best[settled]))
                k = np.flatnonzero(open_)
                if len(k):
                    opened += _window(stepper, k, first, last, new, layer, qi=qi, lo=lo, hi=hi, depth=depth, off=off, best=best, bound=bound)
            todo.put(opened)
            if not done:
                continue
            qi, lo, hi, score = (np.concatenate(x) for x in zip(*done))
            hit = score >= floor[qi]
            yield ids[qi[hit]], lo[hit], hi[hit], score[hit], todo.less if todo else FAR


def spread(index: ShardIndex, ids: np.ndarray, lo: np.ndarray, hi: np.ndarray, score: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query, sequence id and best score of every sequence under the settled intervals, each pair once."""
    if not len(ids):
        return ids, ids, score
    size = hi - lo
    row = np.repeat(np.arange(len(ids)), size)
    rank = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size) + lo[row]
    seq = index.seq_of(rank).astype(np.int64)
    q, s = ids[row], score[row]
    order = np.lexsort((-s, seq, q))
    q, seq, s = q[order], seq[order], s[order]
    first = np.ones(len(q), bool)
    first[1:] = (q[1:] != q[:-1]) | (seq[1:] != seq[:-1])
    return q[first], index.seq_ids[seq[first]], s[first]


def hits(index: ShardIndex, queries: list[Query], scheme: ScoringScheme, schedule: str = "level", rules: PruneRules = PruneRules(), counters: Counters | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All answers of a shard: query, sequence id, score, the strongest alignment of each pair."""
    parts = [spread(index, *x[:4]) for x in settle(index, queries, scheme, schedule, rules, counters)]
    if not parts:
        z = np.zeros(0, np.int64)
        return z, z, z
    q, s, v = (np.concatenate(x) for x in zip(*parts))
    order = np.lexsort((-v, s, q))
    q, s, v = q[order], s[order], v[order]
    first = np.ones(len(q), bool)
    first[1:] = (q[1:] != q[:-1]) | (s[1:] != s[:-1])
    return q[first], s[first], v[first]


def ranked_all(index: ShardIndex, queries: list[Query], scheme: ScoringScheme, top_k: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Places of queries in the list, sequence ids and scores; each query's in falling order of score, as soon as they are final.

    With top_k the search for a query stops once k sequences are out and no tie with the last is left. Together, queries
    go down several bounds at once: a few more columns for far fewer steps; a query alone goes strictly best first.
    """
    for at in range(0, len(queries), RANKED):
        part = [Query(k, q.codes, q.min_score) for k, q in enumerate(queries[at:at + RANKED])]
        most = np.array([int(bounds.rest_gain(q.codes, scheme).max()) for q in part])
        wanted, count = np.ones(len(part), bool), np.zeros(len(part), np.int64)
        held, seen, before = [], [np.zeros(0, np.int64)] * len(part), 0

        def release(less: int) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
            """Answers that are final, new ones of each query."""
            nonlocal held
            q, lo, hi, score = (np.concatenate(x) for x in zip(*held))
            # Scores at the open bound wait: others of that score may still settle, and they come out together.
            final = wanted[q] & (score > most[q] - less)
            later = wanted[q] & ~final
            held = [(q[later], lo[later], hi[later], score[later])]
            q, seq, score = spread(index, q[final], lo[final], hi[final], score[final])
            order = np.lexsort((seq, -score, q))
            q, seq, score = q[order], seq[order], score[order]
            keep = np.ones(len(q), bool)
            for k in np.unique(q):
                a, b = np.searchsorted(q, [k, k + 1])
                keep[a:b] = ~np.isin(seq[a:b], seen[k])
                own = a + np.flatnonzero(keep[a:b])
                if top_k is not None and count[k] + len(own) >= top_k:
                    last = score[own[top_k - count[k] - 1]]
                    keep[a:b] &= score[a:b] >= last
                    wanted[k] = False
                count[k] += keep[a:b].sum()
                seen[k] = np.append(seen[k], seq[a:b][keep[a:b]])
            return (q[keep] + at, seq[keep], score[keep]) if keep.any() else None

        for *found, less in settle(index, part, scheme, "best", wanted=wanted, band=BAND if len(part) > 1 else 1):
            held.append(tuple(found))
            if less > before:
                before = less
                if (out := release(less)) is not None:
                    yield out
        if held and (out := release(FAR)) is not None:
            yield out


def ranked(index: ShardIndex, query: Query, scheme: ScoringScheme, top_k: int | None = None) -> Iterator[tuple[int, int]]:
    """(sequence id, score) of one query in falling order of score, as soon as each is final; see ranked_all."""
    for _, seq, score in ranked_all(index, [query], scheme, top_k):
        yield from zip(seq.tolist(), score.tolist())
