"""MinHash near-dedup with fast similarity sketches, banding, exact verification and components.

Sketch: `size` bins and up to 2 * size rounds. Round i < size throws every shingle into a random bin
with the value i + a random fraction; round size + i throws all of them into bin i. A bin keeps its
least value, and rounds stop once every bin is full, so every coordinate fills and agrees with
probability equal to the Jaccard similarity, with concentration bounds.

Bands of ROWS coordinates propose candidates: 128 coordinates in 32 bands of 4 miss a pair at 0.8
with probability (1 - 0.8^4)^32 < 1e-7. Texts with the same shingle set are one class, so copies
never meet. Two passes find the links between classes that share a band:

1. Within a band's bucket every class is proposed to the bucket's smallest class (a star, so a bucket
   of g classes gives g pairs) and to its next NEIGHBOURS classes in the order of the following bands.
   Pairs are verified on full shingle sets, first each class with the one that it shares most bands
   with, then the pairs whose ends are not connected yet.
2. Buckets of more than two classes that still hold two components are compared whole. Their classes
   are dealt to families (what shares buckets) and blocks of BLOCK classes; for every pair of blocks that
   some open bucket joins, one task compares the components of the two with each other: pairs whose
   sketches agree in AGREE coordinates of 128 (a pair at 0.8 stays under that with probability < 1e-9)
   and whose sizes allow the threshold are verified on full sets in the task, which puts out one link
   for two components and never the pairs. So a bucket of any size ends with all its pairs verified,
   connected or excluded by their sketches, and the result does not depend on the number of partitions.
   Blocks of one large component are not compared with each other, so work follows the pairs between
   components, not the size of a group of copies.

Components are found by hooking and pointer doubling, with checkpoints. Only texts that occur in
pairs are shingled again; a bitmap of their ids, of at most FILTER_BITS bits, lets the scan pass over
most others before the exact join (a full bitmap only saves less).

Defined cases: null text or no words: empty set, linked with nothing, kept; a null id sorts first
and stays null in component_id; rows that repeat an id are one document, so their texts' classes are
in one component, also if the texts differ; fewer words than the shingle width: the whole sequence is
one shingle; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.llm import kernel as K
from ranked_align.llm import plans

SIZE, ROWS, NEIGHBOURS = 128, 4, 3
AGREE, BLOCK, BLOCK_BYTES = 74, 512, 8 << 20
FILTER_BITS = 1 << 24
SLICE, SET_BYTES = 1 << 20, 4 << 20


def shingle_sets(w: K.Words, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all rows, sorted within each row, and the n + 1 cuts between rows."""
    h = w.hash()
    gram = K.mix(K.window_hash(h, width), 5)
    ok = w.row[:len(gram)] == w.row[width - 1:width - 1 + len(gram)]
    row, gram = w.row[:len(gram)][ok], gram[ok]
    short = np.flatnonzero((w.count > 0) & (w.count < width))
    if len(short):
        # A short text's only shingle: all its words in order.
        extra = np.zeros(len(short), np.uint64)
        for k in range(width - 1):
            more = w.count[short] > k
            extra[more] = extra[more] * K.U64(0x9E3779B97F4A7C15) + h[w.first[short[more]] + k] + K.U64(1)
        row, gram = np.append(row, short), np.append(gram, K.mix(extra, 6))
    order = np.lexsort((gram, row))
    row, gram = row[order], gram[order]
    new = K.run_starts(row, gram)
    row, gram = row[new], gram[new]
    return gram, np.searchsorted(row, np.arange(w.rows + 1))


def sketches(gram: np.ndarray, cut: np.ndarray, size: int = SIZE) -> np.ndarray:
    """Fast similarity sketch of each row, one row of `size` 64-bit values each (all ones for an empty set)."""
    n = len(cut) - 1
    out = np.full(n * size, ~K.U64(0))
    count = np.diff(cut)
    row = np.repeat(np.arange(n), count)
    low = K.U64((1 << 54) - 1)
    live = np.flatnonzero(count > 0)
    for i in range(2 * size):
        if not len(live):
            break
        if i == 0 or len(live) < last:
            pick = np.isin(row, live) if len(live) < n else slice(None)
            g, r = gram[pick], row[pick]
        last = len(live)
        x = K.mix(g, 100 + i)
        bin_ = (x % K.U64(size)).astype(np.int64) if i < size else np.full(len(x), i - size)
        value = (K.U64(i) << K.U64(54)) | (K.mix(x) & low)
        cell = r * size + bin_
        np.minimum.at(out, cell, value)
        full = (out.reshape(n, size)[live] != ~K.U64(0)).all(axis=1)
        live = live[~full]
    return out.reshape(n, size)


def _sums(gram: np.ndarray, cut: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums over each row's set, which name its class."""
    full = np.flatnonzero(np.diff(cut) > 0)
    out = np.zeros((2, len(cut) - 1), np.uint64)
    if len(full):
        for k in range(2):
            out[k, full] = np.add.reduceat(K.mix(gram, 7 + k), cut[:-1][full])
    return out[0], out[1]


def _describe(width: int, lower: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, off = K.text_view(batch.column("text"))
            for i, j in K.slices(off, SLICE):
                w = K.Words(buf[off[i]:off[j]], off[i:j + 1] - off[i], lower)
                gram, cut = shingle_sets(w, width)
                n, count = j - i, np.diff(cut)
                a, b = _sums(gram, cut)
                out = sketches(gram, cut)
                bands = np.zeros((n, SIZE // ROWS), np.uint64)
                for k in range(ROWS):
                    bands = bands * K.U64(0x9E3779B97F4A7C15) + K.mix(out[:, k::ROWS], k)
                bands = K.mix(bands ^ K.mix(np.arange(SIZE // ROWS, dtype=np.uint64), 9))  # a key names its band too
                yield pa.RecordBatch.from_pydict({
                    "doc_id": batch.column("doc_id").slice(i, n), "_k": batch.column("_k").slice(i, n),
                    "n_shingles": pa.array(count.astype(np.int64)), "set_a": pa.array(a.view(np.int64)), "set_b": pa.array(b.view(np.int64)),
                    "sketch": K.packed(K.mix(out, 11).astype(np.uint8).reshape(-1), np.arange(n + 1) * SIZE),
                    "bands": pa.ListArray.from_arrays(pa.array(np.append(0, np.where(count > 0, SIZE // ROWS, 0).cumsum()).astype(np.int32)), pa.array(bands[count > 0].reshape(-1).view(np.int64))),
                })

    return run


def _sets(width: int, lower: bool, bits):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = bits.value
        for batch in batches:
            bit = np.asarray(batch.column("bit").to_numpy(), np.int64)
            hit = (words[bit >> 6] >> (bit & 63).astype(np.uint64)) & K.U64(1)
            batch = batch.filter(pa.array(hit.astype(bool)))
            buf, off = K.text_view(batch.column("text"))
            for i, j in K.slices(off, SLICE):
                gram, cut = shingle_sets(K.Words(buf[off[i]:off[j]], off[i:j + 1] - off[i], lower), width)
                a, b = _sums(gram, cut)
                yield pa.RecordBatch.from_pydict({"rep": batch.column("rep").slice(i, j - i), "set_a": pa.array(a.view(np.int64)), "set_b": pa.array(b.view(np.int64)), "grams": K.packed(gram, cut)})

    return run


def _bitmap(ids: DataFrame) -> tuple[int, np.ndarray]:
    """A bitmap of hashed ids (rep) with 16 bits an id, at most FILTER_BITS: its size in bits and its words."""
    n = ids.count()
    size = 1024
    while size < min(16 * n, FILTER_BITS):
        size *= 2
    bit = F.pmod(F.xxhash64("rep"), F.lit(size))
    found = ids.select(bit.alias("b")).groupBy(F.shiftright("b", 6).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(b % 64 as int))")).alias("v")).toArrow()
    words = np.zeros(size // 64, np.uint64)
    words[found["w"].to_numpy()] = found["v"].to_numpy().view(np.uint64)
    return size, words


def _verify(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            size = K.lengths(whole.column("x_grams"), 1) + K.lengths(whole.column("y_grams"), 1)
            for i, j in K.slices(np.append(0, np.cumsum(size)), SET_BYTES):
                batch = whole.slice(i, j - i)
                x, y = batch.column("x_grams"), batch.column("y_grams")
                nx, ny = K.lengths(x, 8), K.lengths(y, 8)
                n = len(batch)
                gram = np.concatenate([K.unpacked(x, np.uint64), K.unpacked(y, np.uint64)])
                row = np.concatenate([np.repeat(np.arange(n), nx), np.repeat(np.arange(n), ny)])
                order = np.lexsort((gram, row))
                gram, row = gram[order], row[order]
                both = np.bincount(row[1:][(gram[1:] == gram[:-1]) & (row[1:] == row[:-1])], minlength=n)
                keep = 100 * both >= percent * (nx + ny - both)
                yield pa.RecordBatch.from_pydict({"x": batch.column("x"), "y": batch.column("y")}).filter(pa.array(keep))

    return run


def _near(neighbours: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = rep = None
        for batch in batches:
            k, r = (np.asarray(batch.column(c).to_numpy()) for c in ("key", "cid"))
            if key is not None:
                k, r = np.append(key, k), np.append(rep, r)
            xs, ys = [], []
            for step in range(1, neighbours + 1):
                if len(k) > step:
                    same = (k[step:] == k[:-step]) & (r[step:] != r[:-step])
                    xs.append(r[step:][same])
                    ys.append(r[:-step][same])
            key, rep = k[-neighbours:], r[-neighbours:]
            if xs:
                x, y = np.concatenate(xs), np.concatenate(ys)
                pair = np.unique(np.stack([np.maximum(x, y), np.minimum(x, y)]), axis=1)
                yield pa.RecordBatch.from_pydict({"x": pa.array(pair[0]), "y": pa.array(pair[1])})

    return run


def buckets(classes: DataFrame) -> DataFrame:
    """Cells (key, cid, next, y) of the buckets that hold two classes or more; y: the bucket's smallest class, next: a sort key.

    classes: cid (BIGINT) and bands (ARRAY<BIGINT>).
    """
    after = lambda s: F.col("bands")[F.pmod(F.col("_b") + s, F.size("bands"))]
    cells = classes.select("cid", F.posexplode("bands").alias("_b", "key"), "bands")
    # Order inside a bucket: the upper halves of the next two bands' keys.
    cells = cells.select("key", "cid", after(1).bitwiseAND(F.lit(-1 << 32)).bitwiseOR(F.shiftrightunsigned(after(2), 32)).alias("next"))
    keys = cells.groupBy("key").agg(F.min("cid").alias("y"), F.max("cid").alias("most")).where("y < most").select("key", "y")
    return cells.join(keys, "key")


def candidates(shared: DataFrame, neighbours: int = NEIGHBOURS) -> DataFrame:
    """Pairs (x, y), x > y, of classes that share a band, and how often: stars and sorted neighbours; linear in the rows."""
    out = shared.where("cid > y").select(F.col("cid").alias("x"), "y")
    if neighbours:
        dealt = shared.repartitionByRange("key", "next", "cid").sortWithinPartitions("key", "next", "cid")
        out = out.unionByName(dealt.select("key", "cid").mapInArrow(_near(neighbours), "x bigint, y bigint"))
    return out.groupBy("x", "y").agg(F.count("*").alias("n"))


def _labelled(cells: DataFrame, low: DataFrame) -> DataFrame:
    return cells.join(low.select(F.col("id").alias("cid"), "low"), "cid", "left").withColumn("low", F.coalesce("low", "cid"))


def open_cells(shared: DataFrame, low: DataFrame) -> DataFrame:
    """Cells (key, cid, low) of the buckets that hold more than two classes and two components."""
    cells = _labelled(shared.select("key", "cid"), low)
    open_ = cells.groupBy("key").agg(F.count("*").alias("n"), F.min("low").alias("a"), F.max("low").alias("b")).where("n > 2 and a < b").select("key")
    return plans.cut(cells.join(open_, "key", "left_semi"))


def families(cells: DataFrame, hops: int = 2) -> DataFrame:
    """(cid, fam): the smallest class within `hops` open buckets, so that classes which share buckets mostly share a family."""
    fam = cells.select("cid", "key", F.col("cid").alias("fam"))
    for _ in range(hops):
        at = fam.groupBy("key").agg(F.min("fam").alias("fam"))
        best = plans.cut(cells.select("cid", "key").join(at, "key").groupBy("cid").agg(F.min("fam").alias("fam")))
        fam = cells.select("cid", "key").join(best, "cid")
    return best


def block_pairs(cells: DataFrame, classes: DataFrame, block: int = BLOCK) -> DataFrame:
    """Rows (p, q, side, cid, low): the classes of each pair of blocks that some open bucket joins.

    A block is (fam, owner, part): about `block` classes or BLOCK_BYTES of sets of a family, of its large component `owner` or of
    its small ones together (owner: the least BIGINT). Blocks of one large component are not paired.
    """
    own = plans.cut(cells.select("cid", "low").distinct().join(families(cells), "cid").join(classes.select("cid", (8 * F.col("n_shingles")).alias("b")), "cid"))
    each = own.groupBy("fam", "low").agg(F.count("*").alias("c"), F.sum("b").alias("b"))
    owner = F.when(F.col("c") <= block, F.lit(plans.LOWEST)).otherwise(F.col("low"))
    parts = each.withColumn("owner", owner).groupBy("fam", "owner").agg(F.ceil(F.greatest(F.sum("c") / block, F.sum("b") / BLOCK_BYTES)).cast("int").alias("parts"))
    named = each.select("fam", "low", owner.alias("owner")).join(parts, ["fam", "owner"])
    part = F.pmod(F.xxhash64(F.when((F.col("owner") == plans.LOWEST) & (F.col("parts") == 1), F.lit(0)).otherwise(F.col("cid"))), F.col("parts")).cast("int")
    placed = plans.cut(own.join(named, ["fam", "low"]).select("cid", F.struct("fam", "owner", part.alias("part")).alias("block")))
    cells = cells.join(placed, "cid").select("key", "cid", "low", "block")
    met = cells.select("key", F.col("block").alias("other")).distinct()
    both = cells.join(met, "key").where((F.col("block.owner") != F.col("other.owner")) | (F.col("block.owner") == plans.LOWEST))
    p, q = F.least("block", "other"), F.greatest("block", "other")
    return both.select(p.alias("p"), q.alias("q"), F.when(F.col("block") == p, 0).otherwise(1).alias("side"), "cid", "low").distinct()


def _runs_of(batches: Iterator[pa.RecordBatch], names: tuple[str, ...]) -> Iterator[pa.Table]:
    """Sorted batches as one table for each value of the named columns."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not len(batch):
            continue
        keys = [np.asarray(batch.column(c).to_numpy(zero_copy_only=False)) for c in names]
        head = np.flatnonzero(K.run_starts(*keys))
        if held and all(held[-1].column(c)[-1].as_py() == batch.column(c)[0].as_py() for c in names):
            head = head[1:]
        at = 0
        for h in head.tolist():
            if h > at:
                held.append(batch.slice(at, h - at))
            if held:
                yield pa.Table.from_batches(held)
            held, at = [], h
        held.append(batch.slice(at))
    if held:
        yield pa.Table.from_batches(held)


def agreements(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Number of equal coordinates of each sketch of x with each of y."""
    out = np.zeros((len(x), len(y)), np.uint8)
    for k in range(x.shape[1]):
        out += x[:, k, None] == y[None, :, k]
    return out


def _meets(percent: int, x: list, y: list, sets: list[np.ndarray], top: int) -> np.ndarray:
    """Which pairs of places (x, y), sorted by x, of sets of numbers under `top` reach the threshold."""
    keep = np.zeros(len(x), bool)
    mark = np.zeros(top, bool)
    n = np.array([len(g) for g in sets])
    head = np.flatnonzero(K.run_starts(x))
    for lo, hi in zip(head.tolist(), np.append(head[1:], len(x)).tolist()):
        own, others = sets[x[lo]], y[lo:hi]
        mark[own] = True
        size = n[others]
        both = np.add.reduceat(mark[np.concatenate([sets[k] for k in others])].astype(np.int64), np.cumsum(size) - size)
        keep[lo:hi] = 100 * both >= percent * (len(own) + size - both)
        mark[own] = False
    return keep


def _across(percent: int):
    """Links between the components of a block pair, one for each two components: sketches and sizes first, then the full sets."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _runs_of(batches, ("g",)):
            side, cid, low = (t.column(c).to_numpy() for c in ("side", "cid", "low"))
            n = np.asarray(K.lengths(t.column("grams"), 8))
            sketch = K.unpacked(t.column("sketch"), np.uint8).reshape(len(t), SIZE)
            code = np.unique(K.unpacked(t.column("grams"), np.uint64), return_inverse=True)[1]
            sets = np.split(code, np.cumsum(n)[:-1])
            a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
            b = b if len(b) else a
            for lo in range(0, len(a), BLOCK):
                mine = a[lo:lo + BLOCK]
                ok = low[mine, None] != low[None, b]
                if b is a:
                    ok &= mine[:, None] > b[None, :]
                ok &= (100 * n[mine, None] >= percent * n[None, b]) & (100 * n[None, b] >= percent * n[mine, None])
                if not ok.any():
                    continue
                i, j = np.nonzero(ok & (agreements(sketch[mine], sketch[b]) >= AGREE))
                x, y = mine[i], b[j]
                keep = _meets(percent, x, y, sets, int(code.max()) + 1) if len(x) else np.zeros(0, bool)
                if keep.any():
                    x, y = x[keep], y[keep]
                    one = np.unique(np.stack([np.minimum(low[x], low[y]), np.maximum(low[x], low[y])]), axis=1, return_index=True)[1]
                    x, y = cid[x[one]], cid[y[one]]
                    yield pa.RecordBatch.from_pydict({"x": pa.array(np.maximum(x, y)), "y": pa.array(np.minimum(x, y))})

    return run


def across(cells: DataFrame, classes: DataFrame, sets: DataFrame, percent: int, block: int = BLOCK) -> DataFrame:
    """Links (x, y), x > y, between the components of open buckets: no two components that a link joins inside a bucket stay apart."""
    whole = classes.select("cid", "sketch").join(sets, "cid")
    rows = block_pairs(cells, classes, block).select(F.xxhash64("p", "q").alias("g"), "side", "cid", "low").join(whole, "cid")
    return rows.repartition("g").sortWithinPartitions("g").mapInArrow(_across(percent), "x bigint, y bigint")


def _roots(parents: DataFrame) -> DataFrame:
    """Root of each node of a forest of rows (id, low), low < id, one row an id: pointers double until none moves."""
    now = parents
    while True:
        up = now.select(F.col("id").alias("low"), F.col("low").alias("_up"))
        now = plans.cut(now.select("id", "low").join(up, "low", "left").select("id", F.coalesce("_up", "low").alias("low"), F.col("_up").isNotNull().alias("moved")))
        if now.where("moved").isEmpty():
            return now.select("id", "low")


def _merged(labels: DataFrame | None, step: DataFrame) -> DataFrame:
    """Labels after another step: rows (id, low) for ids that are not the smallest of their component."""
    if labels is None:
        return step
    later = step.select(F.col("id").alias("low"), F.col("low").alias("_next"))
    return labels.join(later, "low", "left").select("id", F.coalesce("_next", "low").alias("low")).unionByName(step)


def _relabelled(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """Links (x, y), x > y, between the components of their ends; links inside one are gone."""
    x, y = (labels.select(F.col("id").alias(c), F.col("low").alias(f"_{c}")) for c in "xy")
    ends = edges.join(x, "x", "left").join(y, "y", "left").select(F.coalesce("_x", "x").alias("x"), F.coalesce("_y", "y").alias("y"))
    return ends.where("x <> y").select(F.greatest("x", "y").alias("x"), F.least("x", "y").alias("y")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """Smallest id reachable over the links (x, y), x > y: rows (id, low), low < id, for all ids that are not smallest.

    Each round hooks every component to the smallest one that it has a link to, follows the pointers to
    their roots and drops the links that are inside one component now; it ends with the last link.
    """
    labels = None
    while True:
        step = _roots(edges.groupBy(F.col("x").alias("id")).agg(F.min("y").alias("low")))
        labels = _merged(labels, step)
        edges = plans.cut(_relabelled(edges, step))
        if edges.isEmpty():
            return plans.cut(labels)


def describe(docs: DataFrame, width: int, lower: bool = True) -> DataFrame:
    base = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), plans.ordered_id().alias("_k"), F.col("text").cast("string").alias("text"))
    return base.mapInArrow(_describe(width, lower), "doc_id bigint, _k bigint, n_shingles bigint, set_a bigint, set_b bigint, sketch binary, bands array<bigint>")


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, lower: bool = True, neighbours: int = NEIGHBOURS, block: int = BLOCK) -> DataFrame:
    """Rows doc_id, n_shingles, component_id (smallest id reachable over links of at least `percent`), kept."""
    rows = plans.cut(describe(docs, width, lower))
    full = rows.where("n_shingles > 0")
    classes = full.groupBy("set_a", "set_b").agg(F.min("_k").alias("rep"), F.first("n_shingles").alias("n_shingles"), F.first("sketch").alias("sketch"), F.first("bands").alias("bands"))
    classes = plans.cut(classes.withColumn("cid", F.monotonically_increasing_id()))  # the checkpoint keeps the numbers
    shared = plans.cut(buckets(classes.select("cid", "bands")))
    pairs = plans.cut(candidates(shared, neighbours))
    wanted = classes.select("cid", "rep", "set_a", "set_b").join(shared.select("cid").distinct(), "cid", "left_semi")
    size, words = _bitmap(wanted)
    bits = docs.sparkSession.sparkContext.broadcast(words)
    texts = docs.select(plans.ordered_id().alias("rep"), F.col("text").cast("string").alias("text"))
    sets = texts.withColumn("bit", F.pmod(F.xxhash64("rep"), F.lit(size))).mapInArrow(_sets(width, lower, bits), "rep bigint, set_a bigint, set_b bigint, grams binary")
    sets = plans.cut(sets.join(wanted, ["rep", "set_a", "set_b"]).groupBy("cid").agg(F.first("grams").alias("grams")))

    def verified(some: DataFrame) -> DataFrame:
        both = some.select("x", "y").join(sets.select(F.col("cid").alias("y"), F.col("grams").alias("y_grams")), "y").join(sets.select(F.col("cid").alias("x"), F.col("grams").alias("x_grams")), "x")
        return plans.cut(both.select("x", "y", "x_grams", "y_grams").mapInArrow(_verify(percent), "x bigint, y bigint"))

    best = plans.cut(pairs.groupBy("x").agg(F.max(F.struct("n", "y")).alias("b")).select("x", F.col("b.y").alias("y")))
    low = components(plans.cut(verified(best).unionByName(_same_id(full, classes))))
    # Of the pairs that are left, only those between two components matter.
    left, right = (low.select(F.col("id").alias(c), F.col("low").alias(f"_{c}")) for c in "xy")
    rest = pairs.select("x", "y").join(best, ["x", "y"], "left_anti").join(left, "x", "left").join(right, "y", "left")
    more = verified(rest.where(F.coalesce("_x", "x") != F.coalesce("_y", "y")).select("x", "y"))
    if not more.isEmpty():
        low = _merged(low, components(_relabelled(more, low)))
    left_open = open_cells(shared, low)
    if not left_open.isEmpty():
        more = plans.cut(across(left_open, classes, sets, percent, block))
        if not more.isEmpty():
            low = _merged(low, components(_relabelled(more, low)))
    named = _labelled(classes.select("cid", "set_a", "set_b", "rep"), low)
    least = named.groupBy("low").agg(F.min("rep").alias("least"))
    named = named.join(least, "low").select("set_a", "set_b", "least")
    out = rows.select("doc_id", "_k", "n_shingles", "set_a", "set_b").join(named, ["set_a", "set_b"], "left")
    least = F.when(F.col("n_shingles") > 0, F.col("least")).otherwise(F.col("_k"))
    return out.select("doc_id", "n_shingles", F.when(least == plans.LOWEST, None).otherwise(least).alias("component_id"), (least == F.col("_k")).alias("kept"))


def _same_id(rows: DataFrame, classes: DataFrame) -> DataFrame:
    """Links (x, y), x > y, between the classes of rows that repeat an id with different texts."""
    twice = rows.groupBy("_k").agg(F.min("set_a").alias("a"), F.max("set_a").alias("b")).where("a < b").select("_k")
    ends = rows.select("_k", "set_a", "set_b").join(twice, "_k", "left_semi").join(classes.select("cid", "set_a", "set_b"), ["set_a", "set_b"])
    first = ends.groupBy("_k").agg(F.min("cid").alias("y"))
    return ends.join(first, "_k").where("cid > y").select(F.col("cid").alias("x"), "y").distinct()


#: The contract's result over pairs that share a shingle; quick enough for small tables.
ORACLE = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 4 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i + 3], ' ') END AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 2, 2))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
b AS (SELECT x.doc_id AS x, y.doc_id AS y, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY x.doc_id, y.doc_id),
l AS (SELECT x, y FROM b JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * c >= 80 * (nx.n + ny.n - c)),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT doc_id AS id, doc_id AS low FROM d UNION SELECT e.y, r.low FROM r JOIN e ON e.x = r.id WHERE r.low < e.y)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.low AS component_id, c.low = d.doc_id AS kept
FROM d LEFT JOIN n ON n.doc_id = d.doc_id JOIN (SELECT id, min(low) AS low FROM r GROUP BY id) c ON c.id = d.doc_id
"""
