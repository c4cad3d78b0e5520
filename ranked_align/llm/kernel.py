"""Array kernels over Arrow text columns: words, hashes, shingles, bucketed chunks.

All functions work on a whole Arrow batch at once with numpy, so no Python loop runs per word.
Words are maximal runs of bytes other than 0x20 and 0x09 to 0x0D; UTF-8 bytes above 0x7F are
always word bytes, so splitting bytes equals splitting code points.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
_rng = np.random.Generator(np.random.PCG64(20240229))
#: Random 64-bit value of each byte; white space counts as zero.
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | U64(1)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_BYTE[_SPACE] = 0
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = U64(0x9E3779B97F4A7C15)
_STEP = U64(0xD6E8FEB86659FD93)
_POW = np.ones(1, dtype=np.uint64)


def _powers(n: int) -> np.ndarray:
    global _POW
    if len(_POW) < n:
        out = np.full(max(n, 64, 2 * len(_POW)), _BASE, dtype=np.uint64)
        out[0] = 1
        _POW = np.multiply.accumulate(out)
    return _POW


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit finaliser; different seeds give unrelated hashes of the same values."""
    x = x + U64((0xA0761D6478BD642F * (2 * seed + 1)) & (2**64 - 1))
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def text_view(col: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and n + 1 offsets of a string column; a null is an empty text."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
        if isinstance(col, pa.ChunkedArray):
            col = pa.concat_arrays(col.chunks) if col.num_chunks else pa.array([], pa.string())
    if not pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    if col.null_count:
        col = col.fill_null("")
    n = len(col)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, off, data = col.buffers()
    off = np.frombuffer(off, np.int64, n + 1 + col.offset)[col.offset:]
    lo, hi = int(off[0]), int(off[-1])
    buf = np.frombuffer(data, np.uint8, hi)[lo:] if data is not None and hi else np.zeros(0, np.uint8)
    return buf, off - lo


def slices(off: np.ndarray, size: int) -> Iterator[tuple[int, int]]:
    """Row ranges of about `size` bytes each (one row at least)."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + size, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


class Words:
    """The words of some texts: start and end byte, row and rank in the row of each."""

    def __init__(self, buf: np.ndarray, off: np.ndarray, lower: bool = False):
        self.buf = _LOWER[buf] if lower else buf
        self.off, self.rows = off, len(off) - 1
        n = len(buf)
        inside = ~_SPACE[buf]
        cut = np.zeros(n + 1, dtype=bool)
        cut[off] = True
        before = np.ones(n, dtype=bool)
        before[1:] = ~inside[:-1]
        self.start = np.flatnonzero(inside & (before | cut[:n]))
        after = np.ones(n, dtype=bool)
        after[:-1] = ~inside[1:]
        self.end = np.flatnonzero(inside & (after | cut[1:])) + 1
        self.row = np.searchsorted(off, self.start, "right") - 1
        self.first = np.searchsorted(self.start, off)  # first word of each row, n + 1 values
        self.count = np.diff(self.first)

    def __len__(self) -> int:
        return len(self.start)

    def hash(self) -> np.ndarray:
        """A 64-bit hash of each word."""
        if not len(self.start):
            return np.zeros(0, np.uint64)
        lo = self.start[0]
        longest = int((self.end - self.start).max())
        size = np.diff(np.append(self.start, len(self.buf)))
        rank = np.arange(lo, len(self.buf)) - np.repeat(self.start, size)
        np.minimum(rank, longest, out=rank)
        value = _BYTE[self.buf[lo:]] * _powers(longest + 1)[rank]
        return mix(np.add.reduceat(value, self.start - lo) + (self.end - self.start).astype(np.uint64))

    def text(self, k: int) -> bytes:
        return self.buf[self.start[k]:self.end[k]].tobytes()


def window_hash(h: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hash of each run of `width` values; shorter by width - 1 (empty if too few)."""
    if len(h) < width:
        return np.zeros(0, np.uint64)
    done, total, part, size = 0, None, h, 1
    while True:
        if width & size:
            piece = part[done:done + len(h) - width + 1]
            shift = U64(pow(int(_STEP), size, 2**64))
            total = piece.copy() if total is None else total * shift + piece
            done += size
        if done == width:
            return total
        power = U64(pow(int(_STEP), size, 2**64))
        part = part[:-size] * power + part[size:] if len(part) > size else part[:0]
        size *= 2


def sliding(h: np.ndarray, width: int, fn=np.minimum) -> np.ndarray:
    """fn over each run of `width` values."""
    if len(h) < width:
        return h[:0]
    part, size = h, 1
    while size * 2 <= width:
        part = fn(part[:-size], part[size:])
        size *= 2
    rest = width - size
    return fn(part[:len(part) - rest], part[rest:]) if rest else part


def packed(values: np.ndarray, offsets: np.ndarray) -> pa.Array:
    """Binary array whose i-th value holds values[offsets[i]:offsets[i + 1]]."""
    values = np.ascontiguousarray(values)
    at = np.asarray(offsets, dtype=np.int64) * values.itemsize
    if at[-1] < 2**31:
        return pa.Array.from_buffers(pa.binary(), len(at) - 1, [None, pa.py_buffer(at.astype(np.int32)), pa.py_buffer(values.tobytes())])
    raw = memoryview(values.tobytes())
    return pa.array([bytes(raw[a:b]) for a, b in zip(at[:-1], at[1:])], pa.binary())


def unpacked(col: pa.Array | pa.ChunkedArray, dtype) -> np.ndarray:
    """All values of a column of packed arrays, one after another."""
    parts = []
    for a in col.chunks if isinstance(col, pa.ChunkedArray) else [col]:
        if len(a):
            large = pa.types.is_large_binary(a.type)
            _, off, data = a.buffers()
            off = np.frombuffer(off, np.int64 if large else np.int32, len(a) + 1 + a.offset)
            lo, hi = int(off[a.offset]), int(off[a.offset + len(a)])
            if hi > lo:
                parts.append(np.frombuffer(data, np.uint8, hi)[lo:].tobytes())
    return np.frombuffer(b"".join(parts), dtype)


def lengths(col: pa.Array | pa.ChunkedArray, itemsize: int) -> np.ndarray:
    """Number of values in each row of a packed column."""
    import pyarrow.compute as pc

    return np.asarray(pc.binary_length(col).to_numpy(zero_copy_only=False), dtype=np.int64) // itemsize


def chunked(bucket: np.ndarray, columns: dict[str, np.ndarray], extra: dict[str, int] | None = None) -> pa.RecordBatch | None:
    """One row for each bucket: its number, and each column's values packed. extra: constants."""
    if not len(bucket):
        return None
    order = np.argsort(bucket, kind="stable")
    b = bucket[order]
    head = np.flatnonzero(np.append(True, b[1:] != b[:-1]))
    off = np.append(head, len(b))
    out = {"bucket": pa.array(b[head].astype(np.int32))}
    out |= {k: pa.array(np.full(len(head), v, np.int32)) for k, v in (extra or {}).items()}
    out |= {k: packed(v[order], off) for k, v in columns.items()}
    return pa.RecordBatch.from_pydict(out)


def run_starts(*keys: np.ndarray) -> np.ndarray:
    """True where a row of sorted keys differs from the row above."""
    new = np.ones(len(keys[0]), dtype=bool)
    if len(new) > 1:
        same = np.ones(len(new) - 1, dtype=bool)
        for k in keys:
            same &= k[1:] == k[:-1]
        new[1:] = ~same
    return new
