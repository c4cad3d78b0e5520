"""Mixing sources to target weights: capped water-filling, then seeded repetitions.

Targets: every source gets its weight's share of the budget; a source whose share passes EPOCHS times
its size is clamped there and the excess is shared again by weight until none is above. That is
target = min(cap, weight * level) with the level at which targets add up to the budget, and the
level is the largest (budget - caps of the j sources that fill first) / (weights of the rest) over j.

Sampling: each document is taken floor(target / size of source) whole times; the rest of the target
is filled with documents in the order of a seeded hash, the last one in part. Every run agrees.

The table of sources has one row a source and is computed with windows; the running sum inside a
source is cut into hash buckets (ranks.py), so a hot source is no hot task.

Defined cases: null sources come last; null or empty texts have size 0 and are taken 0 words;
sources of size 0 have target 0; repeated rows are documents of their own; extra columns stay in mix().
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.llm import plans, ranks

WEIGHTS, BUDGET, EPOCHS, SEED = (3, 1, 2), 1.5, 2, "mix-1-"
_WORD = r"[^\x20\x09-\x0D]+"


def n_words(text: str | Column = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text) if isinstance(text, str) else text, F.lit(_WORD)), F.lit(0)).cast("bigint")


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, budget: float = BUDGET, epochs: int = EPOCHS) -> DataFrame:
    """Rows source, source_size, target; sizes: source and size of each document."""
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())  # one row a source
    pick = F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    s = s.withColumn("_place", F.row_number().over(order)).withColumn("_weight", pick.cast("bigint")).withColumn("_cap", F.col("source_size") * epochs)
    first = Window.orderBy(F.col("_cap") / F.col("_weight"), "_place")
    filled = F.coalesce(F.sum("_cap").over(first.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("double")
    rest = F.sum("_weight").over(first.rowsBetween(Window.currentRow, Window.unboundedFollowing)).cast("double")
    every = Window.partitionBy()
    s = s.withColumn("_level", (F.sum("source_size").over(every).cast("double") * budget - filled) / rest)
    level = F.max("_level").over(every)
    return s.select("source", "source_size", F.least(F.col("_cap").cast("double"), F.col("_weight").cast("double") * level).alias("target"))


def _taken(df: DataFrame, narrow: DataFrame) -> DataFrame:
    """df (with doc_id, source, size) with source_size, target and taken. narrow: doc_id, source, size of the same rows."""
    def keyed(x: DataFrame) -> DataFrame:
        source = F.coalesce(F.concat(F.lit("s"), F.col("source").cast("string")), F.lit("n"))
        x = x.withColumn("_source", source).withColumn("_hash", F.md5(F.concat(F.lit(SEED), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).cast("binary")))
        return x.withColumn("_slice", F.substring("_hash", 1, 3))

    goal = targets(narrow).withColumnRenamed("source", "_named")
    goal = goal.withColumn("_source", F.coalesce(F.concat(F.lit("s"), F.col("_named").cast("string")), F.lit("n"))).drop("_named")
    order = [F.col("_hash"), F.col("doc_id").cast("bigint").asc_nulls_first(), F.col("size")]
    out = ranks.running(keyed(df), keyed(narrow), ["_source"], "_slice", order, F.col("size"), "_before", "_total")
    out = out.join(goal, "_source")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("bigint")
    rest = F.floor(F.col("target") - whole * F.col("source_size")).cast("bigint")
    part = F.greatest(F.lit(0).cast("bigint"), F.least(F.col("size"), rest - F.col("_before")))
    return out.withColumn("taken", whole * F.col("size") + part).withColumn("_whole", whole).drop("_source", "_hash", "_slice", "_before", "_total")


def plan(docs: DataFrame) -> DataFrame:
    """Rows doc_id, size, source_size, target, taken."""
    rows = plans.cut(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("source").cast("string").alias("source"), n_words().alias("size")))
    return _taken(rows, rows).select("doc_id", "size", "source_size", "target", "taken")


def mix(docs: DataFrame) -> DataFrame:
    """The documents of the mix with all their columns: whole repetitions; a part is rounded to the nearest whole."""
    names = [c for c in docs.columns if c != "size"]
    sized = docs.withColumn("size", n_words())
    out = _taken(sized.select(*names, "size"), plans.cut(sized.select("doc_id", "source", "size")))
    copies = F.when(F.col("size") > 0, F.round(F.col("taken") / F.col("size"))).otherwise(F.col("_whole")).cast("int")
    return out.withColumn("_copy", F.explode(F.when(copies > 0, F.sequence(F.lit(1), copies)).otherwise(F.array().cast("array<int>")))).select(*names)


ORACLE = r"""
WITH d AS (SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, row_number() OVER (ORDER BY encode(source) NULLS LAST) AS place FROM s),
v AS (SELECT *, CAST([3, 1, 2][CAST((place - 1) % 3 + 1 AS INT)] AS BIGINT) AS weight, source_size * 2 AS cap FROM w),
l AS (SELECT *, (CAST(sum(source_size) OVER () AS DOUBLE) * 1.5e0
        - CAST(coalesce(sum(cap) OVER (ORDER BY CAST(cap AS DOUBLE) / CAST(weight AS DOUBLE), place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE))
        / CAST(sum(weight) OVER (ORDER BY CAST(cap AS DOUBLE) / CAST(weight AS DOUBLE), place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS DOUBLE) AS level FROM v),
t AS (SELECT source, source_size, least(CAST(cap AS DOUBLE), CAST(weight AS DOUBLE) * max(level) OVER ()) AS target FROM l),
r AS (SELECT d.doc_id, d.size, t.source_size, t.target,
        CASE WHEN t.source_size > 0 THEN CAST(floor(t.target / t.source_size) AS BIGINT) ELSE 0 END AS whole,
        CAST(coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5('mix-1-' || coalesce(CAST(d.doc_id AS VARCHAR), '')), d.doc_id NULLS FIRST, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
  CAST(whole * size + greatest(0, least(size, CAST(floor(target - whole * source_size) AS BIGINT) - before)) AS BIGINT) AS taken FROM r
"""
