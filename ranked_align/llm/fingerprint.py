"""Homomorphic multiset fingerprints, in DataFrame functions only.

A text's elements are its paragraphs (lines with a word). Each is hashed to a wide vector and the
vectors are summed lane by lane modulo 2^60, so the order of paragraphs does not matter and a
paragraph goes in or out by adding or subtracting its vector.

A fingerprint is an array of LONGS longs, each summed modulo 2^60:
- 1 count of paragraphs and WIDE full-width lanes of uniform hashes of whole paragraphs: equality of
  multisets of paragraphs;
- 1 count of pieces and LANES packed lanes: pieces are runs of up to PIECE words of a paragraph, so an
  edit inside a long paragraph counts in part. Each long carries two counters of 30 bits, the number of
  pieces whose hash has bit s or s + LANES set; a string has fewer than 2^30 pieces, so counters never
  carry over. Twice a counter less the count is a sum of random signs, so the cosine of these sums
  estimates the cosine of the two multisets of pieces: the likeness.

The edited text and its neighbour need the next document in descending id: documents are cut into
id ranges at quantiles, and the last row of each range is repeated as the first of the following
one, so that one window inside each range finds every neighbour. Ranges hold about RANGE_ROWS rows up
to MOST_RANGES of them; an id that fills several ranges is cut further by its texts' hashes. The bounds
and the ends of ranges travel as arrays that are read by position.

Defined cases: null text: empty; empty multiset: all zero, likeness 1 to another empty one and 0 to
others; null ids sort first; rows that repeat an id are ordered by their text's hash; one document
is its own neighbour; other columns are ignored.
"""

from __future__ import annotations

import itertools
from collections import Counter

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.llm import plans

WIDE, LANES, BITS = 4, 30, 30
LONGS = 2 + WIDE + LANES
PIECE, RANGE_ROWS, MOST_RANGES = 4, 1000, 100_000
_M60 = (1 << 60) - 1
_LOW = (1 << BITS) - 1
#: Pieces whose bits are counted in bytes at a time, and the bytes of a long.
RUN, BYTES = 127, 8
_ONES = 0x0101010101010101
_LINES = r"[^\n]*[^\x20\x09-\x0D][^\n]*"
# No match ends sooner by giving back symbols, so none are kept for that.
_PIECES = r"[^\x20\x09-\x0D]++(?:[\x20\x09]++[^\x20\x09-\x0D]++){0,%d}+" % (PIECE - 1)


def paragraphs(text: Column) -> Column:
    """The elements: lines that hold a word."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(_LINES), F.lit(0))


def pieces(text: Column) -> Column:
    """Runs of up to PIECE words of one line."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(_PIECES), F.lit(0))


def _sum(hashes: Column, of) -> Column:
    return F.aggregate(hashes, F.lit(0).cast("bigint"), lambda a, h: (a + of(h)).bitwiseAND(F.lit(_M60)))


def with_lanes(df: DataFrame, text: str, name: str) -> DataFrame:
    """df with the fingerprint of a text column as an array of LONGS longs.

    The hashes are columns of their own: they are used once a sum, so the optimiser keeps them apart
    and the text is split and hashed once. Bits are first counted in runs of RUN pieces, BYTES bits in the
    bytes of one long, as each step of a fold costs about the same whatever it adds; a byte holds RUN, the upper one without the sign.
    """
    wide = [_sum(F.col("_whole"), lambda h, k=k: F.xxhash64(F.lit(k + 1), h).bitwiseAND(F.lit(_M60))) for k in range(WIDE)]
    count = lambda c: F.size(c).cast("bigint")
    hashed = df.withColumn("_whole", F.transform(paragraphs(F.col(text)), lambda x: F.xxhash64(F.lit(0), x))).withColumn("_parts", F.transform(pieces(F.col(text)), lambda x: F.xxhash64(F.lit(0), x)))
    # sequence() counts downwards where there is no piece: then its one run is empty.
    starts = F.sequence(F.lit(0), F.greatest(F.size("_parts") - 1, F.lit(0)), F.lit(RUN))
    hashed = hashed.withColumn("_runs", F.transform(starts, lambda k: F.slice(F.col("_parts"), k + 1, F.lit(RUN))))
    # One array of sums for each shift; an item for each run.
    in_bytes = lambda s: F.transform("_runs", lambda run: F.aggregate(run, F.lit(0).cast("bigint"), lambda a, h: a + F.shiftrightunsigned(h, s).bitwiseAND(F.lit(_ONES))))
    hashed = hashed.withColumn("_bytes", F.array(*[in_bytes(s) for s in range(BYTES)]))
    at = lambda x, b: F.shiftrightunsigned(x, BYTES * (b // BYTES)).bitwiseAND(F.lit(RUN).cast("bigint"))
    item = lambda b: F.aggregate(F.col("_bytes")[b % BYTES], F.lit(0).cast("bigint"), lambda a, x: a + at(x, b))
    bits = [item(s) + F.shiftleft(item(s + LANES), BITS) for s in range(LANES)]
    return hashed.withColumn(name, F.array(count("_whole"), *wide, count("_parts"), *bits)).drop("_whole", "_parts", "_runs", "_bytes")


def add(a: Column, b: Column) -> Column:
    """Fingerprint of the union of two multisets."""
    return F.zip_with(a, b, lambda x, y: (x + y).bitwiseAND(F.lit(_M60)))


def remove(a: Column, b: Column) -> Column:
    """Fingerprint of a without the elements of b, which must be among them."""
    return F.zip_with(a, b, lambda x, y: (x - y).bitwiseAND(F.lit(_M60)))


def text_of(a: Column) -> Column:
    """15 hex digits a lane."""
    return F.array_join(F.transform(a, lambda x: F.lower(F.lpad(F.hex(x), 15, "0"))), "")


def _signs(a: Column) -> Column:
    n = a[1 + WIDE]
    packed = F.slice(a, 3 + WIDE, LANES)
    each = lambda k: F.transform(packed, lambda x: (2 * F.shiftrightunsigned(x, BITS * k).bitwiseAND(F.lit(_LOW)) - n).cast("double"))
    return F.concat(each(0), each(1))


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def likeness(a: Column, b: Column) -> Column:
    """Estimated cosine of two multisets from their fingerprints, 0 to 1; 1 for equal ones."""
    x, y = _signs(a), _signs(b)
    size = F.sqrt(_dot(x, x) * _dot(y, y))
    return F.when(a == b, F.lit(1.0)).when(size > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), _dot(x, y) / size))).otherwise(F.lit(0.0))


def _array(values: list[int | None]) -> Column:
    """A constant array of longs; one literal string in the plan, whatever its length. A cast of the whole array is
    folded to a literal by the optimiser; a transform() would be computed again for each row and step of a search."""
    return F.split(F.lit(",".join("" if v is None else str(v) for v in values)), ",").try_cast("array<bigint>")


def _place(bounds: list[int], array: Column, id_: Column) -> Column:
    """Number of bounds not above the id, by binary search over the sorted array."""
    steps, step = [], 1
    while step <= len(bounds):
        steps.insert(0, step)
        step *= 2
    return F.aggregate(
        F.array(*map(F.lit, steps)), F.lit(0),
        lambda at, s: F.when((at + s <= len(bounds)) & (F.element_at(array, F.least(at + s, F.lit(len(bounds)))) <= id_), at + s).otherwise(at),
    )


def with_next(docs: DataFrame, columns: dict[str, str], rows: int = RANGE_ROWS) -> DataFrame:
    """docs (doc_id, text and more) with columns of the next document in descending id; after the last comes the first.

    columns: name in docs -> name of the neighbour's value; rows: about the rows of a range.
    """
    ids = docs.select(plans.ordered_id().alias("_k"))
    n, lo = ids.agg(F.count("*"), F.min("_k")).first()
    if not n:
        return docs.select("*", *(F.col(c).alias(v) for c, v in columns.items()))
    ranges = int(min(MOST_RANGES, max(1, n // rows, min(n // 8, 256))))
    cuts = ids.agg(F.percentile_approx("_k", [k / ranges for k in range(1, ranges)], max(10_000, 4 * ranges))).first()[0] if ranges > 1 else []
    cuts = [int(c) for c in cuts or []]
    # An id at two cuts or more fills ranges by itself: it gets a range of its own, in parts by its texts' hashes.
    often = {c: k for c, k in Counter(cuts).items() if k > 1}
    bounds = sorted({*cuts, lo, *often, *(c + 1 for c in often if c < 2**63 - 1)})
    parts = [often.get(c, 1) for c in bounds]
    base = [0, *itertools.accumulate(parts)][:-1]
    placed = docs.withColumn("_k", plans.ordered_id()).withColumn("_t", F.xxhash64("text"))
    own = _place(bounds, _array(bounds), F.col("_k"))  # 1 or more, as the least id is a bound
    placed = placed.withColumn("_own", own)
    split = F.element_at(_array(parts), F.col("_own"))
    # Upper bits of the hash, so that parts follow its order.
    part = F.floor((F.shiftright("_t", 32) + F.lit(1 << 31)) * split / F.lit(1 << 32)).cast("bigint")
    placed = placed.withColumn("_range", F.element_at(_array(base), F.col("_own")) + part).drop("_own")
    # Two longs for each range: bounded by MOST_RANGES.
    tails = {r["_range"]: (r["t"]["_k"], r["t"]["_t"]) for r in placed.select("_range", "_k", "_t").groupBy("_range").agg(F.max(F.struct("_k", "_t")).alias("t")).collect()}
    order = sorted(tails)
    after = dict(zip(order, [*order[1:], order[0]]))
    dense = range(order[-1] + 1)
    at = (F.col("_range") + 1).cast("int")
    tail_k, tail_t, follow = (F.element_at(_array(v), at) for v in ([tails.get(r, (None, None))[0] for r in dense], [tails.get(r, (None, None))[1] for r in dense], [after.get(r) for r in dense]))
    mine = F.struct(F.col("_range").alias("r"), F.lit(1).alias("g"))
    copies = F.when((F.col("_k") == tail_k) & (F.col("_t") == tail_t), F.array(mine, F.struct(follow.alias("r"), F.lit(0).alias("g")))).otherwise(F.array(mine))
    spread = placed.withColumn("_at", F.explode(copies))
    w = Window.partitionBy("_at.r").orderBy("_at.g", "_k", "_t")
    out = spread.select("*", *(F.lag(c).over(w).alias(v) for c, v in columns.items()))
    return out.where("_at.g = 1").drop("_k", "_t", "_range", "_at")


def edits(docs: DataFrame) -> DataFrame:
    """Rows doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    base = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    base = with_lanes(base, "text", "own")
    both = with_next(base, {"text": "next_text", "own": "next_own"})
    n = F.char_length("text")
    third = F.expr("char_length(text) div 3").cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), (n - third).cast("int")), F.substring(F.col("next_text"), F.lit(1), third))
    both = both.select("doc_id", n.cast("bigint").alias("n_chars"), edited.alias("edited"), "own", "next_own")
    both = with_lanes(both, "edited", "other").withColumn("edited_sha256", F.sha2("edited", 256)).drop("edited")
    return both.select(
        "doc_id", "n_chars", "edited_sha256", text_of(F.col("own")).alias("fingerprint"), text_of(F.col("other")).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("other")).alias("near_edited"), likeness(F.col("own"), F.col("next_own")).alias("near_next"),
    )
