"""Substring dedup by relative Lempel-Ziv parsing against hash-partitioned reference blocks.

The reference is the corpus itself, cut into blocks by the anchor of each window: the smallest
ANCHOR-word hash inside the window. Equal windows have equal anchors, so each block holds every
occurrence of its windows. A block's windows are indexed by a suffix array over window symbols; for each
place, the nearest suffixes of earlier places give the longest match that starts earlier (a smaller
id, or the same one and an earlier start). A document is then factored greedily: at each place the
longest earlier match is a factor, the parse jumps to its end, and the windows that cross the boundary
are looked up in turn; a window without an earlier match is a literal. Every factor is `width` words
long at least, so each is a duplicate span, and every window that starts earlier too lies in one.

Data flow, with one shuffle of the texts in all (both joins reuse it):
1. scan: anchors of each document, packed by block (8 + 4 + 4 bytes an anchor, one word in seven);
2. blocks of anchors: those that occur once are dropped, the rest are told to their documents;
3. documents with told anchors: windows over them, parsed against the batch itself as a block; what
   has no earlier match there is packed by block;
4. blocks of windows: parsed likewise; factors are told to the documents, which drop the covered words.
So copies are collapsed inside each batch before a shuffle, and a block gets one entry a batch for a
text that fills a third of all rows.

Defined cases: a null text has no words; a null id sorts before all ids; rows that repeat an id
stand at the same place, so a window at the same start of both is first in both; texts under
`width` words lose nothing; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.llm import kernel as K
from ranked_align.llm import plans

ANCHOR = 8
SLICE = 4 << 20
_FACTOR = "_k bigint, tag bigint, start int, length int, source_id bigint, source_start int"


def _ids(batch: pa.RecordBatch, name: str) -> np.ndarray:
    return np.asarray(batch.column(name).to_numpy(zero_copy_only=False), dtype=np.int64)


def _anchors(h: np.ndarray, row: np.ndarray, width: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash of each k-word run, smallest hash of each window, whether the window lies in one row, and which runs are the smallest of a window."""
    gram = K.mix(K.window_hash(h, k), 1) | K.U64(1)
    span = width - k + 1
    least = K.sliding(gram, span)
    whole = row[:len(least)] == row[width - 1:width - 1 + len(least)]
    shown = np.where(whole, least, K.U64(0))
    pad = np.zeros(span - 1, np.uint64)
    most = K.sliding(np.concatenate([pad, shown, pad]), span, np.maximum)
    return gram, least, whole, most[:len(gram)] == gram


def _tags(w: K.Words, h: np.ndarray) -> np.ndarray:
    """A 62-bit hash of the words of each row; tells rows of one id apart."""
    out = np.zeros(w.rows, np.uint64)
    full = np.flatnonzero(w.count > 0)
    if len(full):
        out[full] = np.add.reduceat(K.mix(h ^ K.mix(np.arange(len(h), dtype=np.uint64) - np.repeat(w.first[:-1], w.count).astype(np.uint64))), w.first[full])
    return (out >> K.U64(2)).astype(np.int64)


def _scan(width: int, blocks: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = _ids(batch, "_k")
            buf, off = K.text_view(batch.column("text"))
            for i, j in K.slices(off, SLICE):
                w = K.Words(buf[off[i]:off[j]], off[i:j + 1] - off[i])
                if len(w) < width:
                    continue
                gram, _, _, taken = _anchors(w.hash(), w.row, width, ANCHOR)
                at = np.flatnonzero(taken)
                key, doc = gram[at], ids[i:j][w.row[at]]
                at = (at - w.first[w.row[at]]).astype(np.int32)
                order = np.argsort(key, kind="stable")
                key, doc, at = key[order], doc[order], at[order]
                head = K.run_starts(key)
                group = np.cumsum(head) - 1
                many = np.bincount(group)[group] > 1
                # What repeats inside the batch is known already; its first place still asks for others.
                out = K.chunked((key[head] % K.U64(blocks)).astype(np.int64), {"key": key[head], "doc": doc[head], "at": at[head], "known": many[head].astype(np.uint8)}, {"kind": 0})
                if out is not None:
                    yield out
                rest = many & ~head
                if rest.any():
                    out = K.chunked(((doc[rest] ^ at[rest]) % blocks).astype(np.int64), {"key": np.zeros(rest.sum(), np.uint64), "doc": doc[rest], "at": at[rest], "known": np.ones(rest.sum(), np.uint8)}, {"kind": 1})
                    yield out

    return run


def _told(doc: np.ndarray, at: np.ndarray) -> pa.Table:
    """Rows of an id and its packed positions."""
    if not len(doc):
        return pa.table({"_k": pa.array([], pa.int64()), "at": pa.array([], pa.binary())})
    order = np.argsort(doc, kind="stable")
    doc, at = doc[order], at[order]
    head = np.flatnonzero(K.run_starts(doc))
    return pa.table({"_k": pa.array(doc[head]), "at": K.packed(at, np.append(head, len(doc)))})


def _recurring(table: pa.Table) -> pa.Table:
    """Of one block: the places of the anchors that occur more than once."""
    kind = np.repeat(table.column("kind").to_numpy(), K.lengths(table.column("key"), 8))
    key, doc = K.unpacked(table.column("key"), np.uint64), K.unpacked(table.column("doc"), np.int64)
    at, known = K.unpacked(table.column("at"), np.int32), K.unpacked(table.column("known"), np.uint8).astype(bool)
    asked = kind == 0
    _, group, n = np.unique(key[asked], return_inverse=True, return_counts=True)
    keep = known.copy()
    keep[np.flatnonzero(asked)[n[group] > 1]] = True
    return _told(doc[keep], at[keep])


def _runs(doc, row, start, *same) -> np.ndarray:
    """True where a sorted list of window starts begins a new run (another row, a gap, or one of `same` changes)."""
    new = K.run_starts(doc, row, *same)
    if len(start) > 1:
        new[1:] |= start[1:] != start[:-1] + 1
    return new


def _suffix_order(sym: np.ndarray, left: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array of runs of symbols by prefix doubling, and the common prefix of each suffix with the one above.

    left: symbols from each place to the end of its run.
    """
    n = len(sym)
    levels, step = [(1, np.unique(sym, return_inverse=True)[1].astype(np.int32))], 1
    while step < left.max() and levels[-1][1].max() + 1 < n:
        rank = levels[-1][1]
        ahead = np.zeros(n, np.int64)
        more = np.flatnonzero(left > step)
        ahead[more] = rank[more + step] + 1
        levels.append((2 * step, np.unique(rank.astype(np.int64) * (n + 2) + ahead, return_inverse=True)[1].astype(np.int32)))
        step *= 2
    order = np.argsort(levels[-1][1], kind="stable")
    a, b = order[:-1].copy(), order[1:].copy()
    most = np.minimum(left[a], left[b])
    same = np.zeros(len(a), np.int64)
    for size, rank in reversed(levels):
        go = np.flatnonzero(same < most)
        go = go[rank[a[go]] == rank[b[go]]]
        same[go] += size
        a[go] += size
        b[go] += size
        np.minimum(a, n - 1, out=a)
        np.minimum(b, n - 1, out=b)
    return order, np.append(0, np.minimum(same, most))


def _nearest(place: np.ndarray, common: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each row of a suffix array, the nearest row above of a smaller place (-1: none) and their common prefix; pointers double."""
    prev, low = np.arange(len(place)) - 1, common.copy()
    go = np.arange(len(place))
    while True:
        prev[go[low[go] == 0]] = -1
        go = go[prev[go] >= 0]
        go = go[place[prev[go]] >= place[go]]
        if not len(go):
            return prev, np.where(prev >= 0, low, 0)
        p = prev[go]
        low[go], prev[go] = np.minimum(low[go], low[p]), prev[p]


def longest_earlier(sym: np.ndarray, left: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of each place, the length of the longest match with symbols that start at a smaller place, and where (0 and -1: none)."""
    if not len(sym):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order, common = _suffix_order(sym, left)
    up, above = _nearest(place[order], common)
    down, below = _nearest(place[order][::-1], np.append(0, common[1:][::-1]))
    down, below = np.where(down >= 0, len(order) - 1 - down, -1)[::-1], below[::-1]
    take = np.where(above >= below, up, down)
    length, source = np.zeros(len(sym), np.int64), np.full(len(sym), -1)
    length[order] = np.maximum(above, below)
    source[order] = np.where(take >= 0, order[take], -1)
    return length, source


def greedy(sym: np.ndarray, new: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Greedy parse of runs of symbols (`new`: a run begins): the places where factors start, the length at every place, and its source."""
    n = len(sym)
    head = np.flatnonzero(new)
    stop = np.repeat(np.append(head[1:], n), np.diff(np.append(head, n)))
    # Only stretches of symbols that recur can match; the others are literals.
    _, code, count = np.unique(sym, return_inverse=True, return_counts=True)
    again = np.flatnonzero(count[code] > 1)
    length, source = np.zeros(n, np.int64), np.full(n, -1)
    if len(again):
        fresh = new[again].copy()
        fresh[0] = True
        fresh[1:] |= np.diff(again) > 1
        cut = np.flatnonzero(fresh)
        left = np.repeat(np.append(cut[1:], len(again)), np.diff(np.append(cut, len(again)))) - np.arange(len(again))
        size, at = longest_earlier(code[again], left, place[again])
        length[again] = size
        source[again] = np.where(at >= 0, again[at], -1)
    ahead = np.where(length > 0, np.arange(n), n)
    ahead = np.append(np.minimum.accumulate(ahead[::-1])[::-1], n)
    starts, now, end = [], head, stop[head] if len(head) else head
    while len(now):
        now = ahead[now]
        ok = now < end
        now, end = now[ok], end[ok]
        starts.append(now)
        now = now + length[now]
    return np.sort(np.concatenate(starts)) if starts else head, length, source


def _places(doc: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Number of each place in the order of id and start; equal ones share it."""
    order = np.lexsort((start, doc))
    out = np.empty(len(doc), np.int64)
    out[order] = np.cumsum(K.run_starts(doc[order], start[order]))
    return out


def _symbols(key: np.ndarray, also: np.ndarray) -> np.ndarray:
    """A number for each distinct window."""
    order = np.lexsort((also, key))
    out = np.empty(len(key), np.int64)
    out[order] = np.cumsum(K.run_starts(key[order], also[order]))
    return out


def _windows(width: int, blocks: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = _ids(batch, "_k")
            buf, off = K.text_view(batch.column("text"))
            told = batch.column("told")
            for i, j in K.slices(off, SLICE):
                w = K.Words(buf[off[i]:off[j]], off[i:j + 1] - off[i])
                if len(w) < width:
                    continue
                h = w.hash()
                gram, least, whole, _ = _anchors(h, w.row, width, ANCHOR)
                part = told.slice(i, j - i)
                flat = part.flatten()
                size = K.lengths(flat, 4)
                per_row = np.asarray(pa.compute.list_value_length(part).fill_null(0).to_numpy(zero_copy_only=False), dtype=np.int64)
                cell = np.repeat(np.repeat(np.arange(j - i), per_row), size)
                at = K.unpacked(flat, np.int32).astype(np.int64)
                ok = at < w.count[cell]
                at = (at + w.first[cell])[ok]
                hot = np.unique(gram[at[at < len(gram)]])
                if not len(hot):
                    continue
                # A window is a candidate if its anchor is a told one.
                place = np.minimum(np.searchsorted(hot, least), len(hot) - 1)
                at = np.flatnonzero(whole & (hot[place] == least))
                if not len(at):
                    continue
                key = K.mix(K.window_hash(h, width), 2)[at]
                also = (K.window_hash(K.mix(h, 3), width)[at] >> K.U64(32)).astype(np.uint32)
                row, anchor = w.row[at], least[at]
                doc, tag = ids[i:j][row], _tags(w, h)[row]
                start = (at - w.first[row]).astype(np.int32)
                d, length, source = greedy(_symbols(key, also), _runs(doc, row, start), _places(doc, start))
                yield from _entries(length == 0, row, doc, tag, start, anchor, key, also, blocks)
                if len(d):
                    src = source[d]
                    b = ((doc[d] ^ start[d]) % blocks).astype(np.int64)
                    out = K.chunked(b, {"doc": doc[d], "tag": tag[d], "start": start[d], "length": length[d].astype(np.int32), "source_id": doc[src], "source_start": start[src]}, {"kind": 1})
                    yield _wide(out)

    return run


_WIDE = ("doc", "tag", "start", "length", "source_id", "source_start", "key", "also")


def _wide(batch: pa.RecordBatch) -> pa.RecordBatch:
    empty = pa.nulls(len(batch), pa.binary())
    return pa.RecordBatch.from_pydict({"bucket": batch.column("bucket"), "kind": batch.column("kind")} | {k: batch.column(k) if k in batch.schema.names else empty for k in _WIDE})


def _entries(own, row, doc, tag, start, anchor, key, also, blocks) -> Iterator[pa.RecordBatch]:
    """The windows that are first in the batch, run-coded: runs of one anchor go to its block."""
    d = np.flatnonzero(own)
    if not len(d):
        return
    head = np.flatnonzero(_runs(doc[d], row[d], start[d], anchor[d]))
    size = np.diff(np.append(head, len(d)))
    block = (anchor[d] % K.U64(blocks)).astype(np.int64)
    runs = K.chunked(block[head], {"doc": doc[d][head], "tag": tag[d][head], "start": start[d][head], "length": size.astype(np.int32)}, {"kind": 0})
    cells = K.chunked(block, {"key": key[d], "also": also[d]}, {"kind": 0})
    out = {k: runs.column(k) for k in runs.schema.names} | {"key": cells.column("key"), "also": cells.column("also")}
    yield _wide(pa.RecordBatch.from_pydict(out))


def _factors(table: pa.Table) -> pa.Table:
    """The factors of one block: those that batches found, and the greedy parse of the windows that had no earlier match there."""
    is_run = np.asarray(table.column("kind").to_numpy()) == 0
    ask, known = table.filter(pa.array(is_run)), table.filter(pa.array(~is_run))
    parts = [{k: K.unpacked(known.column(c), t) for k, c, t in (("_k", "doc", np.int64), ("tag", "tag", np.int64), ("start", "start", np.int32), ("length", "length", np.int32), ("source_id", "source_id", np.int64), ("source_start", "source_start", np.int32))}]
    size = K.unpacked(ask.column("length"), np.int32).astype(np.int64)
    if len(size):
        first = np.cumsum(size) - size
        run = np.repeat(np.arange(len(size)), size)
        doc = K.unpacked(ask.column("doc"), np.int64)[run]
        tag = K.unpacked(ask.column("tag"), np.int64)[run]
        start = K.unpacked(ask.column("start"), np.int32)[run] + (np.arange(len(run)) - first[run]).astype(np.int32)
        new = np.zeros(len(run), bool)
        new[first] = True
        sym = _symbols(K.unpacked(ask.column("key"), np.uint64), K.unpacked(ask.column("also"), np.uint32))
        d, length, source = greedy(sym, new, _places(doc, start))
        src = source[d]
        parts.append({"_k": doc[d], "tag": tag[d], "start": start[d], "length": length[d].astype(np.int32), "source_id": doc[src], "source_start": start[src]})
    return pa.table({k: np.concatenate([p[k] for p in parts]) for k in parts[0]})


def _apply(width: int, with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, off = K.text_view(batch.column("text"))
            told = batch.column("told")
            for i, j in K.slices(off, SLICE):
                w = K.Words(buf[off[i]:off[j]], off[i:j + 1] - off[i])
                h = w.hash()
                part = told.slice(i, j - i)
                per_row = np.asarray(pa.compute.list_value_length(part).fill_null(0).to_numpy(zero_copy_only=False), dtype=np.int64)
                cover = np.zeros(len(w) + 1, np.int64)
                if per_row.sum():
                    flat = part.flatten()
                    tag, start, length = (np.asarray(flat.field(k).to_numpy(zero_copy_only=False)) for k in ("tag", "start", "length"))
                    row = np.repeat(np.arange(j - i), per_row)
                    mine = _tags(w, h)[row] == tag
                    lo = (w.first[row] + start)[mine]
                    np.add.at(cover, lo, 1)
                    np.add.at(cover, lo + length[mine] + width - 1, -1)
                gone = np.cumsum(cover[:-1]) > 0
                text, cut = kept_text(w, ~gone)
                n_removed = np.bincount(w.row[gone], minlength=j - i)
                raw = memoryview(text)
                out = {"doc_id": batch.column("doc_id").slice(i, j - i), "n_words": pa.array(w.count.astype(np.int64)), "n_removed": pa.array(n_removed.astype(np.int64))}
                out["kept_sha256"] = pa.array([hashlib.sha256(raw[a:b]).hexdigest() for a, b in zip(cut[:-1], cut[1:])], pa.string())
                if with_text:
                    out["kept_text"] = pa.array([str(raw[a:b], "utf-8", "replace") for a, b in zip(cut[:-1], cut[1:])], pa.string())
                yield pa.RecordBatch.from_pydict(out)

    return run


def kept_text(w: K.Words, keep: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The kept words of each row, joined by one space: all bytes, and the n + 1 cuts between rows."""
    row, n = w.row[keep], len(w.buf)
    start, end = w.start[keep], w.end[keep]
    edge = np.zeros(n + 1, np.int32)
    edge[start] += 1
    edge[end] -= 1
    mask = np.cumsum(edge[:-1]) > 0
    spaced = np.flatnonzero(row[1:] == row[:-1]) if len(row) > 1 else np.zeros(0, np.int64)
    mask[end[spaced]] = True
    buf = w.buf.copy()
    buf[end[spaced]] = 0x20
    total = np.zeros(n + 1, np.int64)
    np.cumsum(mask, out=total[1:])
    return buf[mask].tobytes(), total[w.off]


def factors(docs: DataFrame, width: int = 20) -> DataFrame:
    """Duplicate spans: `start` of the first of `length` windows of `width` words, with the source of that window.

    Rows: _k (the id, the least BIGINT for null), tag (hash of the text), start, length (in windows;
    the span has length + width - 1 words), source_id, source_start.
    """
    base = _base(docs)
    return _parse(base, base, width, plans.bucket_count(docs))


def _base(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), plans.ordered_id().alias("_k"), F.col("text").cast("string").alias("text"))


def _parse(scan: DataFrame, dealt: DataFrame, width: int, blocks: int) -> DataFrame:
    anchors = scan.select("_k", "text").mapInArrow(_scan(width, blocks), "bucket int, kind int, key binary, doc binary, at binary, known binary")
    told = anchors.groupBy("bucket").applyInArrow(_recurring, "_k bigint, at binary")
    told = told.groupBy("_k").agg(F.collect_list("at").alias("told"))
    asked = dealt.join(told, "_k").select("doc_id", "_k", "text", "told")  # the same columns as in remove_repeats, so that the shuffle is reused
    wide = "bucket int, kind int, " + ", ".join(f"{c} binary" for c in _WIDE)
    return asked.mapInArrow(_windows(width, blocks), wide).groupBy("bucket").applyInArrow(_factors, _FACTOR)


def remove_repeats(docs: DataFrame, width: int = 20, with_text: bool = True) -> DataFrame:
    """Each document without the words of windows that start earlier too.

    Rows: doc_id, n_words, n_removed, kept_sha256, and kept_text if asked for. One row for each row.
    """
    if width <= ANCHOR:
        raise ValueError(f"width must be over {ANCHOR}")
    base = _base(docs)
    spans = _parse(base, base, width, plans.bucket_count(docs))
    spans = spans.groupBy("_k").agg(F.collect_list(F.struct("tag", "start", "length")).alias("told"))
    schema = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string" + ", kept_text string" * with_text
    return base.join(spans, "_k", "left").select("doc_id", "_k", "text", "told").mapInArrow(_apply(width, with_text), schema)


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
words AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM d),
win AS (SELECT doc_id, start, array_to_string(w[start:start + 19], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 18)) AS start FROM d)),
dup AS (SELECT doc_id, start FROM (SELECT doc_id, start, row_number() OVER (PARTITION BY s ORDER BY doc_id, start) AS k FROM win) WHERE k > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(start, start + 20)) AS p FROM dup),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS t FROM words ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id),
n AS (SELECT doc_id, count(*) AS n_removed FROM gone GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(n.n_removed, 0) AS n_removed, sha256(coalesce(kept.t, '')) AS kept_sha256
FROM d LEFT JOIN kept ON kept.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""
