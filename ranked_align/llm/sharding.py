"""Sharding by proportional stratified interleaving.

Within each source, rows are ranked in the order of a seeded hash; row r of n gets the fraction
(2r + 1) / 2n. Sorting all rows by that fraction interleaves the sources in proportion everywhere,
so cutting the sequence into equal stretches gives every shard the mixture of the whole. The law is
`rows`: shard sizes in rows differ by one at most.

Both rankings are running sums over buckets (ranks.py), whose number grows with the input: no task
holds a source or a shard.

Defined cases: null sources form one stratum; null texts have size 16 and crc32 0; equal fractions
are ordered by source, hash, id and text (its size and crc32 in digest()), so reruns agree and rows
that repeat an id and differ keep their places; rows that repeat all of it are ranked one after
another; extra columns stay in assign() and the internal names start with an underscore.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ranked_align.llm import plans, ranks

SHARDS, SEED = 40, 11


def _source() -> Column:
    """Sources as non-null strings; null is a stratum of its own."""
    return F.coalesce(F.concat(F.lit("s"), F.col("source").cast("string")), F.lit("n"))


def interleave(df: DataFrame, narrow: DataFrame, tie: list[Column], seed: int = SEED) -> DataFrame:
    """df with `_position` (0-based) and `_rows` (their number). narrow: doc_id and source of the same rows; tie: orders rows that repeat an id."""
    # Buckets are prefixes of the sort keys: 4,096 of them at least, about 4 MB of rows in each.
    digits = 3
    while 16**digits < plans.bucket_count(df) and digits < 6:
        digits += 1

    def keyed(x: DataFrame) -> DataFrame:
        h = F.md5(F.concat(F.lit(f"shard-{seed}-"), F.coalesce(F.col("doc_id").cast("bigint").cast("string"), F.lit(""))).cast("binary"))
        return x.withColumn("_source", _source()).withColumn("_hash", h).withColumn("_slice", F.substring("_hash", 1, digits))

    one = F.lit(1).cast("bigint")
    by_hash = [F.col("_hash"), F.col("doc_id").cast("bigint").asc_nulls_first()]
    few = keyed(narrow.select("doc_id", "source")).select("doc_id", "_source", "_hash", "_slice")

    def ranked(x: DataFrame, order: list[Column]) -> DataFrame:
        x = ranks.running(x, few, ["_source"], "_slice", order, one, "_rank", "_of").drop("_slice")
        part = F.floor((2 * F.col("_rank") + 1).cast("decimal(38,0)") * 16**digits / (2 * F.col("_of")).cast("decimal(38,0)"))
        return x.withColumn("_all", F.lit(0)).withColumn("_slice", part.cast("bigint"))

    fraction = (2 * F.col("_rank") + 1).cast("double") / (2 * F.col("_of")).cast("double")
    out = ranks.running(ranked(keyed(df), [*by_hash, *tie]), ranked(few, by_hash).select("_all", "_slice"), ["_all"], "_slice", [fraction, F.col("_source"), *by_hash, *tie], one, "_position", "_rows")
    return out.drop("_source", "_hash", "_slice", "_all", "_rank", "_of")


def _cut(shards: int) -> tuple[Column, Column]:
    """Shard and slot of a position."""
    shard = F.expr(f"(_position * {shards}) div _rows")
    return shard.cast("int"), F.col("_position") - F.expr(f"(((_position * {shards}) div _rows) * _rows + {shards - 1}) div {shards}")


def assign(docs: DataFrame, shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """All rows and columns of docs with shard (INT) and slot (BIGINT, gapless from 0 in each shard)."""
    names = [c for c in docs.columns if c not in ("shard", "slot")]
    shard, slot = _cut(shards)
    return interleave(docs.select(*names), docs, [F.xxhash64("text"), F.col("text")], seed).select(*names, shard.alias("shard"), slot.alias("slot"))


def digest(docs: DataFrame, shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """Rows doc_id, size, text_crc32, law, shard, slot, grown_shard (null under this law)."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "source", (F.octet_length(text) + 16).cast("bigint").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    rows = plans.cut(rows)
    shard, slot = _cut(shards)
    out = interleave(rows, rows, [F.col("size"), F.col("text_crc32")], seed)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), shard.alias("shard"), slot.alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


#: The table of the checksum follows from its polynomial; a text's bytes come from its hexadecimal form.
ORACLE = r"""
WITH RECURSIVE bits AS (SELECT CAST(b AS BIGINT) AS b, CAST(b AS BIGINT) AS c, 0 AS k FROM range(256) t(b)
  UNION ALL SELECT b, CASE WHEN c & 1 = 1 THEN xor(CAST(3988292384 AS BIGINT), c >> 1) ELSE c >> 1 END, k + 1 FROM bits WHERE k < 8),
tab AS (SELECT list(c ORDER BY b) AS t FROM bits WHERE k = 8),
d AS (SELECT doc_id, source, hex(encode(coalesce(text, ''))) AS h FROM documents),
c AS (SELECT doc_id, source, CAST(length(h) // 2 + 16 AS BIGINT) AS size,
  xor(CAST(4294967295 AS BIGINT), list_reduce(list_transform(range(0, length(h) // 2), lambda i: CAST(('0x' || h[2 * i + 1:2 * i + 2]) AS BIGINT)), lambda a, x: xor(tab.t[(xor(a, x) & 255) + 1], a >> 8), CAST(4294967295 AS BIGINT))) AS text_crc32 FROM d, tab),
r AS (SELECT *, CASE WHEN source IS NULL THEN 'n' ELSE 's' || source END AS src, md5('shard-11-' || coalesce(CAST(doc_id AS VARCHAR), '')) AS h FROM c),
o AS (SELECT *, row_number() OVER (PARTITION BY src ORDER BY h, doc_id NULLS FIRST, size, text_crc32) - 1 AS rank, count(*) OVER (PARTITION BY src) AS n FROM r),
p AS (SELECT *, row_number() OVER (ORDER BY CAST(2 * rank + 1 AS DOUBLE) / CAST(2 * n AS DOUBLE), encode(src), h, doc_id NULLS FIRST, size, text_crc32) - 1 AS position, count(*) OVER () AS rows FROM o)
SELECT doc_id, size, text_crc32, 'rows' AS law, CAST(position * 40 // rows AS INT) AS shard,
  CAST(position - ((position * 40 // rows) * rows + 39) // 40 AS BIGINT) AS slot, CAST(NULL AS INT) AS grown_shard FROM p
"""
