"""One shard's generalized suffix tree as a sorted suffix list with common-prefix lengths.

A tree node is an interval of suffix ranks with a depth; its children are the pieces of the interval
between ranks whose common prefix with the rank above is exactly that depth. All splits of all
depths are kept in one sorted array, so the children of many nodes are found by two binary searches
without any pointer. Suffixes are ordered to `depth` symbols; equal ones stay in one leaf interval.
"""

from __future__ import annotations

from functools import cached_property

import numpy as np
import pyarrow as pa

SAME = 60_000  # common prefix of suffixes that are equal to the depth of the index


def _packed(codes: np.ndarray, bits: int, per: int) -> np.ndarray:
    """First `per` symbols of each suffix in one integer; zeros from the end mark on."""
    n = len(codes)
    key = np.zeros(n, np.int64)
    alive = np.ones(n, bool)
    padded = np.concatenate([codes, np.zeros(per, codes.dtype)])
    for k in range(per):
        c = padded[k:k + n]
        alive &= c != 0
        key = (key << bits) | np.where(alive, c, 0)
    return key


class ShardIndex:
    """Arrays of one shard.

    codes: symbols with an end mark (0) after each sequence or window; at: text offset of each suffix
    in rank order; lcp: common prefix with the rank above; seq, pos: sequence row and position of each
    suffix; seq_ids: id of each sequence row; depth: symbols to which suffixes are ordered. With
    `whole`, codes hold whole sequences or pieces of them, which begin at `bases`, and seq and pos
    follow from at. What a search may not need is computed on first use.
    """

    def __init__(self, codes, at, lcp, seq, pos, seq_ids, depth, whole=False, bases=None):
        self.codes, self.at, self.seq_ids, self.depth, self.whole = codes, at, seq_ids, int(depth), whole
        self.lcp = lcp if lcp.dtype == np.uint16 else np.minimum(lcp, SAME).astype(np.uint16)
        self.bases = bases if bases is not None and len(bases) else None
        if not whole:
            self.seq, self.pos = seq, pos

    @cached_property
    def split(self) -> np.ndarray:
        """Ranks that part from the rank above, by common prefix (a radix sort of 16-bit values)."""
        split = np.argsort(self.lcp[1:], kind="stable") + 1
        return split[:np.count_nonzero(self.lcp[1:] < SAME)] if len(self.at) else split

    @cached_property
    def keys(self) -> np.ndarray:
        return self.lcp[self.split].astype(np.int64) * (len(self.at) + 1) + self.split

    @cached_property
    def _ends(self) -> np.ndarray:
        return np.flatnonzero(self.codes == 0)

    def seq_of(self, rank) -> np.ndarray:
        """Sequence row of the suffixes of these ranks."""
        return np.searchsorted(self._ends, self.at[rank]) if self.whole else self.seq[rank]

    def pos_of(self, rank) -> np.ndarray:
        """Position in its sequence of the suffixes of these ranks."""
        if not self.whole:
            return self.pos[rank]
        row = self.seq_of(rank)
        pos = self.at[rank] - np.append(0, self._ends[:-1] + 1)[row]
        return pos + self.bases[row] if self.bases is not None else pos

    @cached_property
    def seq(self) -> np.ndarray:
        return self.seq_of(slice(None)).astype(np.int32)

    @cached_property
    def pos(self) -> np.ndarray:
        return self.pos_of(slice(None)).astype(np.int32)

    def __len__(self) -> int:
        return len(self.at)

    @classmethod
    def build(cls, texts: list[np.ndarray], seq_ids, depth: int = 128, own: list[int] | None = None, bases: list[int] | None = None) -> ShardIndex:
        """Index of whole sequences (arrays of codes >= 1), or of pieces: own symbols of each, the rest only continues their suffixes."""
        seq_ids = np.asarray(seq_ids, np.int64)
        size = np.array([len(t) for t in texts], np.int64)
        codes = np.concatenate([x for t in texts for x in (t.astype(np.uint8), np.zeros(1, np.uint8))]) if texts else np.zeros(0, np.uint8)
        starts = np.cumsum(size + 1) - size - 1
        owner = np.repeat(np.arange(len(texts)), size + 1)
        offset = np.arange(len(codes)) - starts[owner] if len(codes) else np.zeros(0, np.int64)
        mine = codes != 0 if own is None or not len(codes) else (codes != 0) & (offset < np.asarray(own)[owner])
        out = cls._order(codes, starts, owner, offset, seq_ids, depth, np.flatnonzero(mine))
        return cls(out.codes, out.at, out.lcp, None, None, seq_ids, depth, True, np.asarray(bases, np.int64) if bases is not None and any(bases) else None)

    @classmethod
    def from_windows(cls, windows: list[bytes], ids, pos, depth: int) -> ShardIndex:
        """Index of suffix windows (codes, at most `depth` symbols each): a lexical shard needs no other text."""
        ids, pos = np.asarray(ids, np.int64), np.asarray(pos, np.int64)
        codes = np.frombuffer(b"".join(w + b"\0" for w in windows), np.uint8)
        size = np.array([len(w) for w in windows], np.int64)
        starts = np.cumsum(size + 1) - size - 1
        seq_ids, row = np.unique(ids, return_inverse=True)
        owner = np.repeat(np.arange(len(windows)), size + 1)
        out = cls._order(codes, starts, owner, np.zeros(len(codes), np.int64), np.arange(len(windows)), depth, starts[size > 0])
        window = out.seq
        return cls(out.codes, out.at, out.lcp, row[window].astype(np.int32), pos[window].astype(np.int32), seq_ids, depth)

    @classmethod
    def _order(cls, codes, starts, owner, offset, seq_ids, depth, suffixes) -> ShardIndex:
        n = len(codes)
        if not len(suffixes):
            e = np.zeros(0, np.int32)
            return cls(codes, e.astype(np.int64), e.astype(np.uint16), e, e, seq_ids, depth)
        bits = max(1, int(codes.max()).bit_length())
        per = min(62 // bits, 31)
        ends = np.flatnonzero(codes == 0)
        left = np.repeat(ends, np.diff(ends, prepend=-1)) - np.arange(n)  # symbols before the end mark
        packed = _packed(codes, bits, per)
        # Places of the text in order, end marks first; a rank is the first place of a group of equal prefixes.
        place = np.argsort(packed)
        key = packed[place]
        head = np.ones(n, bool)
        np.not_equal(key[1:], key[:-1], out=head[1:])
        head[:len(ends)] = True
        rank = np.empty(n, np.int64)
        rank[place] = np.maximum.accumulate(np.where(head, np.arange(n), 0))
        levels, step = [(per, rank)], per

        def shared(k: np.ndarray, first: np.ndarray) -> np.ndarray:
            """Those of the places k, some of each group, whose group has several."""
            alone = first.copy()
            alone[:-1] &= first[1:]
            return k[~alone]

        open_ = shared(np.arange(n), head)
        while step < depth and len(open_):
            # Only groups of several are ordered by what follows.
            text = place[open_]
            ahead = rank[np.minimum(text + step, n - 1)] + 1
            ahead[left[text] <= step] = 0
            key = rank[text] * (n + 2) + ahead
            o = np.argsort(key)
            key, text = key[o], text[o]
            place[open_] = text
            first = np.ones(len(text), bool)
            np.not_equal(key[1:], key[:-1], out=first[1:])
            rank = rank.copy()
            rank[text] = open_[np.maximum.accumulate(np.where(first, np.arange(len(text)), 0))]
            open_ = shared(open_, first)
            step *= 2
            levels.append((step, rank))
        # Equal suffixes stay in the order of the text.
        text = place[open_]
        place[open_] = text[np.argsort(rank[text] * n + text)]
        if len(suffixes) == n - len(ends):
            order = place[len(ends):]
        else:
            mine = np.zeros(n, bool)
            mine[suffixes] = True
            order = place[mine[place]]
        a, b = order[:-1].copy(), order[1:].copy()
        same = rank[a] == rank[b]
        run = np.zeros(len(a), np.int64)
        # Only pairs that share their first symbols go through the levels.
        deep = np.flatnonzero((levels[0][1][a] == levels[0][1][b]) & ~same)
        x, y = a[deep], b[deep]
        for size, r in reversed(levels):
            step = np.where(r[x] == r[y], size, 0)
            run[deep] += step
            x += step
            y += step
        a[deep], b[deep] = x, y
        # Equal symbols before the first unequal bit; half of the bits below the highest go, so that it stays when rounded.
        apart = packed[a] ^ packed[b]
        apart &= ~(apart >> 1)
        run += (per * bits - np.frexp(apart.astype(np.float64))[1]) // bits
        lcp = np.zeros(len(order), np.int64)
        lcp[1:] = np.where(same, SAME, run)
        return cls(codes, order, np.minimum(lcp, SAME).astype(np.uint16), owner[order].astype(np.int32), offset[order].astype(np.int32), seq_ids, depth)

    def children(self, lo: np.ndarray, hi: np.ndarray, depth: np.ndarray):
        """Parent number, interval and next symbol (0 at an end mark) of each child of each interval."""
        n = len(self.at)
        wide = np.flatnonzero(hi - lo > 1)
        if not len(wide):
            return np.arange(len(lo)), lo, hi, self.codes[self.at[lo] + depth]
        base = depth[wide].astype(np.int64) * (n + 1)
        first_split = np.searchsorted(self.keys, base + lo[wide], "right")
        splits = np.zeros(len(lo), np.int64)
        a = np.zeros(len(lo), np.int64)
        a[wide] = first_split
        splits[wide] = np.searchsorted(self.keys, base + hi[wide], "left") - first_split
        count = splits + 1
        parent = np.repeat(np.arange(len(lo)), count)
        first = np.cumsum(count) - count
        k = np.arange(len(parent)) - first[parent]
        left = lo[parent]
        inner = np.flatnonzero(k > 0)
        left[inner] = self.split[a[parent[inner]] + k[inner] - 1]
        right = np.empty_like(left)
        right[:-1] = left[1:]
        right[first + count - 1] = hi
        symbol = self.codes[self.at[left] + depth[parent]]
        return parent, left, right, symbol

    def find(self, q: np.ndarray) -> tuple[int, int]:
        """Ranks of the suffixes that start with q, by descent from the root; lo = hi if none."""
        lo, hi = np.array([0]), np.array([len(self.at)])
        for d, c in enumerate(q):
            if lo[0] >= hi[0]:
                return 0, 0
            _, left, right, symbol = self.children(lo, hi, np.array([d]))
            k = np.flatnonzero(symbol == c)
            if not len(k) or c == 0:
                return 0, 0
            lo, hi = left[k], right[k]
        return int(lo[0]), int(hi[0])

    def nodes(self) -> list[dict]:
        """Compact tree, level by level with siblings side by side: dicts of one node each (small shards and statistics)."""
        out, level = [], [(0, len(self.at), 0, -1)]
        number = 0
        while level:
            below = []
            for lo, hi, depth, parent in level:
                leaf = hi - lo == 1 or bool((self.lcp[lo + 1:hi] >= SAME).all())
                node = {"node_no": number, "parent": parent, "lo": lo, "hi": hi, "is_leaf": leaf, "depth": depth, "position": int(self.at[lo]), "at_end": bool(len(self.at) and self.codes[self.at[lo] + depth] == 0)}
                number += 1
                out.append(node)
                if leaf:
                    continue
                inner = depth if number == 1 else int(self.lcp[lo + 1:hi].min())
                node["depth"] = inner
                _, left, right, _ = self.children(np.array([lo]), np.array([hi]), np.array([inner]))
                below += [(int(x), int(y), inner, node["node_no"]) for x, y in zip(left, right)]
            level = below
        return out

    def node_arrays(self) -> dict[str, np.ndarray]:
        """The compact tree as arrays, level by level with siblings side by side: lo, hi, parent, depth, is_leaf."""
        parts, number = [], 0
        lo, hi, parent = np.zeros(1, np.int64), np.full(1, len(self.at), np.int64), np.full(1, -1, np.int64)
        lcp = np.append(self.lcp, np.uint16(0))
        while len(lo):
            wide = hi - lo > 1
            depth = np.zeros(len(lo), np.int64)
            if wide.any():
                edge = np.stack([lo[wide] + 1, hi[wide]], axis=1).reshape(-1)
                depth[wide] = np.minimum.reduceat(lcp, edge)[::2]
            leaf = ~wide | (depth >= SAME)
            if not parts:
                depth[0], leaf[0] = 0, len(self.at) == 1
            parts.append({"lo": lo, "hi": hi, "parent": parent, "depth": depth, "is_leaf": leaf})
            at = np.flatnonzero(~leaf)
            own = number + at
            number += len(lo)
            if not len(at) or not len(self.at):
                break
            k, lo, hi, _ = self.children(lo[at], hi[at], depth[at])
            parent = own[k]
        return {k: np.concatenate([p[k] for p in parts]) for k in parts[0]}

    def pack(self) -> dict:
        """Columns of the stored row: 7 bytes a symbol for whole sequences, whose rows and positions are not stored."""
        own = (lambda x: b"") if self.whole else (lambda x: x().astype(np.int32).tobytes())
        return {
            "codes": self.codes.tobytes(), "at": self.at.astype(np.int32).tobytes(), "lcp": self.lcp.tobytes(),
            "seq": own(lambda: self.seq), "pos": own(lambda: self.pos), "seq_ids": self.seq_ids.astype(np.int64).tobytes(), "depth": self.depth,
            "bases": self.bases.tobytes() if self.bases is not None else b"",
        }

    @classmethod
    def unpack(cls, row: dict) -> ShardIndex:
        """From the columns of a stored row, as bytes or Arrow buffers; arrays are views of them."""
        view = lambda k, t: np.frombuffer(row[k], t) if row.get(k) is not None and len(memoryview(row[k])) else np.zeros(0, t)
        at, seq = view("at", np.int32), view("seq", np.int32)
        return cls(view("codes", np.uint8), at, view("lcp", np.uint16), seq, view("pos", np.int32), view("seq_ids", np.int64), row["depth"], len(seq) < len(at), view("bases", np.int64))


def stored(batch: pa.RecordBatch):
    """Rows of an index batch as dicts; binary columns are buffers, not copies."""
    for k in range(len(batch)):
        row = {}
        for name in batch.schema.names:
            cell = batch.column(name)[k]
            row[name] = cell.as_buffer() if pa.types.is_binary(cell.type) or pa.types.is_large_binary(cell.type) else cell.as_py()
        yield row
