"""Relational operators around answers: as-of and interval joins, range joins on suffix ranks, pivots."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """left with the last `value` of right at or before each row's time, per key; one shuffle, no join.

    Ties: right rows of the same time count as before; among them the largest value wins.
    """
    a = left.select(*left.columns, F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"))
    names = [c for c in left.columns if c != key]
    b = right.select(F.col(key), *[F.lit(None).cast(t).alias(c) for c, t in left.dtypes if c in names], F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    w = Window.partitionBy(key).orderBy("_t", "_side", "_v").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn(f"last_{value}", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(*left.columns, f"last_{value}")


def within(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of one key whose right time is at most `seconds` after the left time.

    Times are cut into cells of that length, so the join is on (key, cell) and a hot key is spread over time.
    """
    micros = lambda c: F.unix_micros(F.col(c))
    step = seconds * 1_000_000
    a = left.withColumn("_cell", F.explode(F.array(F.floor(micros(left_time) / step), F.floor(micros(left_time) / step) + 1)))
    b = right.withColumn("_cell", F.floor(micros(right_time) / step))
    gap = micros(right_time) - micros(left_time)
    return a.join(b, [key, "_cell"]).where((gap >= 0) & (gap <= step)).drop("_cell")


def leaves_under(intervals: DataFrame, suffixes: DataFrame, width: int = 4096) -> DataFrame:
    """(query_id, shard, lo, hi, score) joined with suffix ranks (shard, rank, seq_id, pos) in [lo, hi).

    Intervals are cut at multiples of `width`, so the range join is an equi-join on (shard, cell) with a residual.
    """
    cells = intervals.where("hi > lo").withColumn("_cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    ranks = suffixes.withColumn("_cell", F.floor(F.col("rank") / width))
    return cells.join(ranks, ["shard", "_cell"]).where("rank >= lo and rank < hi").select("query_id", "seq_id", "pos", "score")


def side_by_side(exact: DataFrame, other: DataFrame) -> DataFrame:
    """query_id, seq_id, exact_score, other_score of either search."""
    a = exact.select("query_id", "seq_id", F.col("score").alias("exact_score"))
    b = other.select("query_id", "seq_id", F.col("score").alias("other_score"))
    return a.join(b, ["query_id", "seq_id"], "full_outer")


def sweep_table(swept: DataFrame, es: list[float]) -> DataFrame:
    """The E sweep with one column of answer counts, e_<value>, for each E value."""
    wide = swept.groupBy("query_id", "m").pivot("e", es).agg(F.sum("hits"))
    return wide.select("query_id", "m", *(F.col(f"`{e}`").alias(f"e_{e:g}") for e in es))
