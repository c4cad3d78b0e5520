"""Benchmark decontamination by greedy string tiling with running Karp-Rabin matching.

Words are runs of letters, digits and marks, lower-cased, so case and punctuation do not hide a leak.
Every run of `least` words of the benchmark is hashed (the Karp-Rabin seeds); a document's runs are
looked up in that table. A document and an item that share a seed are tiled: again and again the
longest match of unmarked words is marked in both, until none of `least` words is left. An item's
share of tiled words is its coverage; a document is contaminated if an item's coverage reaches the
threshold. Since tiles need no common order, reordered passages are caught.

The benchmark is read in blocks of at most BLOCK_BYTES of text. One block is broadcast at a time and
hashed in the tasks, and its answers are written before the next one is read; a larger benchmark takes
more passes over the documents, not more memory. Seeds of a document and an item are merged to
matches diagonal by diagonal in arrays; of a run of one repeated seed only so many places are kept at
either end as tiles could ever use (`_spare`).

Defined cases: null or empty texts and items match nothing; items under `least` words are tiled with
their own length as the least; equal items are all reported; a null item_id is reported as null;
rows that repeat a document are reported each; other columns are ignored.
"""

from __future__ import annotations

import heapq
import uuid
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.llm import kernel as K
from ranked_align.llm import plans

LEAST, COVERAGE = 5, 0.5
BLOCK_BYTES = 8 << 20
SLICE, PAIRS = 2 << 20, 1 << 22
_PLAIN = r"[^\pL\pN\pM]+"


def plain(col: pa.Array) -> pa.Array:
    """Lower case, with one space for each run of anything but letters, digits and marks."""
    if pa.types.is_null(col.type):
        col = col.cast(pa.string())
    return pc.replace_substring_regex(pc.utf8_lower(pc.fill_null(col, "")), _PLAIN, " ")


def matches_of(i: np.ndarray, j: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Maximal matches (-length, item start, document start) of seeds, which are places of equal runs of `least` words."""
    order = np.lexsort((i, j - i))
    i, j = i[order], j[order]
    new = K.run_starts(j - i)
    new[1:] |= np.diff(i) > least
    head = np.flatnonzero(new)
    size = i[np.append(head[1:], len(i)) - 1] - i[head] + least
    return list(zip((-size).tolist(), i[head].tolist(), j[head].tolist()))


def tile(item: np.ndarray, doc: np.ndarray, i: np.ndarray, j: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Tiles (item start, document start, length), the longest first; i, j: places of equal runs of `least` words.

    Seeds on one diagonal merge into maximal matches; a match that a longer tile has cut goes back
    into the queue with the pieces that are left. Ties go to the smaller item start, then document start.
    """
    sure = np.ones(len(i), bool)
    for t in range(least):  # equal hashes of runs are checked word by word
        sure &= item[i + t] == doc[j + t]
    matches = matches_of(i[sure], j[sure], least) if sure.any() else []
    heapq.heapify(matches)
    used_item, used_doc, tiles = np.zeros(len(item), bool), {}, []
    while matches:
        size, i, j = heapq.heappop(matches)
        size = -size
        free = [not used_item[i + t] and j + t not in used_doc for t in range(size)]
        if all(free):
            used_item[i:i + size] = True
            used_doc.update(dict.fromkeys(range(j, j + size)))
            tiles.append((i, j, size))
            continue
        t = 0
        while t < size:
            if free[t]:
                end = t
                while end < size and free[end]:
                    end += 1
                if end - t >= least:
                    heapq.heappush(matches, (t - end, i + t, j + t))
                t = end
            t += 1
    return tiles


def _spare(words: int, least: int) -> int:
    """Places that tiles of an item of so many words can block at most: each of the words / least tiles meets under 2 * words starts."""
    return (words // least + 1) * 2 * words + 1


class Seeds:
    """Seed table of one block of the benchmark."""

    def __init__(self, ids: list, texts: list[str], least: int):
        buf, off = K.text_view(plain(pa.array(texts, pa.string())))
        w = K.Words(buf, off)
        h = w.hash()
        self.ids, self.least = ids, least
        self.words = [h[a:b] for a, b in zip(w.first[:-1], w.first[1:])]
        self.longest = int(w.count.max()) if len(w.count) else 0
        self.tables = {}
        for size in sorted({min(least, int(n)) for n in w.count if n}):
            gram = K.window_hash(h, size)
            ok = (w.row[:len(gram)] == w.row[size - 1:size - 1 + len(gram)]) & (np.minimum(w.count, least)[w.row[:len(gram)]] == size)
            at = np.flatnonzero(ok)
            order = at[np.argsort(gram[at], kind="stable")]
            self.tables[size] = gram[order], w.row[order], order - w.first[w.row[order]]

    def hits(self, w: K.Words, h: np.ndarray) -> Iterator[tuple[int, int, int, np.ndarray, np.ndarray]]:
        """Of each document and item that share a seed: document row, item, least match, places in the item and in the document."""
        for size, (key, item, place) in self.tables.items():
            gram = K.window_hash(h, size)
            if not len(gram):
                continue
            ok = w.row[:len(gram)] == w.row[size - 1:size - 1 + len(gram)]
            lo = np.searchsorted(key, gram, "left")
            at = np.flatnonzero(ok & (key[np.minimum(lo, len(key) - 1)] == gram))
            if not len(at):
                continue
            # Of a run of one repeated seed, the middle beyond what tiles could use is left out.
            new = K.run_starts(gram[at], w.row[at])
            new[1:] |= np.diff(at) > 1
            head = np.flatnonzero(new)
            length = np.diff(np.append(head, len(at)))
            spare = _spare(self.longest, size)
            if length.max() > 2 * spare:
                rank = np.arange(len(at)) - np.repeat(head, length)
                at = at[(rank < spare) | (rank >= np.repeat(length, length) - spare)]
            lo = lo[at]
            n = np.searchsorted(key, gram[at], "right") - lo
            # Whole documents, about PAIRS seeds at a time.
            first = np.flatnonzero(K.run_starts(w.row[at]))
            total = np.append(0, np.cumsum(n))[np.append(first, len(at))]
            for a, b in K.slices(total, PAIRS):
                a, b = first[a], first[b] if b < len(first) else len(at)
                yield from self._pairs(w, at[a:b], lo[a:b], n[a:b], item, place, size)

    @staticmethod
    def _pairs(w: K.Words, at: np.ndarray, lo: np.ndarray, n: np.ndarray, item: np.ndarray, place: np.ndarray, size: int):
        slot = np.repeat(lo, n) + (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
        at = np.repeat(at, n)
        row = w.row[at]
        order = np.lexsort((at, item[slot], row))
        row, it = row[order], item[slot][order]
        i, j = place[slot][order], at[order] - w.first[row]
        head = np.flatnonzero(K.run_starts(row, it))
        for a, b in zip(head, np.append(head[1:], len(row))):
            yield int(row[a]), int(it[a]), size, i[a:b], j[a:b]


_last: tuple[str, Seeds | None] = ("", None)


def _table(shared, least: int) -> Seeds:
    """The seed table of a broadcast block, built once in a worker process."""
    global _last
    name, ids, texts = shared.value
    if _last[0] != name:
        _last = name, Seeds(ids, texts, least)
    return _last[1]


def _search(shared, least: int, coverage: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seeds = _table(shared, least)
        for batch in batches:
            ids = batch.column("doc_id")
            buf, off = K.text_view(plain(batch.column("text")))
            out = defaultdict(list)
            for i, j in K.slices(off, SLICE):
                w = K.Words(buf[off[i]:off[j]], off[i:j + 1] - off[i])
                h = w.hash()
                for row, item, size, at, places in seeds.hits(w, h):
                    words = seeds.words[item]
                    reach = np.zeros(len(words) + 1, np.int32)
                    np.add.at(reach, at, 1)
                    np.add.at(reach, at + size, -1)
                    if (np.cumsum(reach[:-1]) > 0).sum() < coverage * len(words):
                        continue  # seeds cannot cover enough words, so tiles cannot
                    tiles = tile(words, h[w.first[row]:w.first[row + 1]], at, places, size)
                    covered = sum(t[2] for t in tiles)
                    if covered >= coverage * len(words):
                        out["doc_id"].append(ids[i + row].as_py())
                        out["item_id"].append(seeds.ids[item])
                        out["n_item_words"].append(len(words))
                        out["n_covered"].append(covered)
                        out["n_tiles"].append(len(tiles))
                        out["coverage"].append(covered / len(words))
            if out:
                yield pa.RecordBatch.from_pydict({k: pa.array(v, pa.float64() if k == "coverage" else pa.int64()) for k, v in out.items()})

    return run


def blocks(benchmark: DataFrame, size: int = BLOCK_BYTES) -> Iterator[tuple[list, list[str]]]:
    """The benchmark in blocks of at most `size` bytes of text (one item at least), streamed to the driver."""
    ids, texts, total = [], [], 0
    for row in benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), F.col("text").cast("string").alias("text")).toLocalIterator():
        n = len((row.text or "").encode())
        if ids and total + n > size:
            yield ids, texts
            ids, texts, total = [], [], 0
        ids.append(row.item_id)
        texts.append(row.text or "")
        total += n
    if ids:
        yield ids, texts


def contaminated(docs: DataFrame, benchmark: DataFrame, least: int = LEAST, coverage: float = COVERAGE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row for each document and item whose coverage reaches the threshold: doc_id, item_id, n_item_words, n_covered, n_tiles, coverage."""
    schema = "doc_id bigint, item_id bigint, n_item_words bigint, n_covered bigint, n_tiles bigint, coverage double"
    base = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    done = part = shared = None
    for ids, texts in blocks(benchmark, block_bytes):
        if part is not None:
            # Another block follows: the answers of this one are written and its broadcast goes.
            done = plans.cut(part) if done is None else done.unionByName(plans.cut(part))
            shared.unpersist(True)
        shared = docs.sparkSession.sparkContext.broadcast((uuid.uuid4().hex, ids, texts))
        part = base.mapInArrow(_search(shared, least, coverage), schema)
    if part is None:
        return base.sparkSession.createDataFrame([], schema)
    return part if done is None else done.unionByName(part)


def clean(docs: DataFrame, benchmark: DataFrame, least: int = LEAST, coverage: float = COVERAGE) -> DataFrame:
    """The documents that hold no benchmark item, with all their columns."""
    bad = contaminated(docs, benchmark, least, coverage).select(F.col("doc_id").alias("_bad")).distinct()
    return docs.join(bad, docs["doc_id"].eqNullSafe(F.col("_bad")), "left_anti")
