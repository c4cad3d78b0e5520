"""Suffix windows of sequences as rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PIECE = 256


def enumerate_suffixes(sequences: DataFrame, depth: int) -> DataFrame:
    """One row for each symbol: seq_id, pos (0-based), window of at most `depth` symbols. Narrow; built-ins only.

    sequences: seq_id, seq.
    """
    # Cutting pieces first keeps substring() short: it scans its text from the start.
    n = F.ceil(F.length("seq") / PIECE).cast("int")
    pieces = sequences.where(F.length("seq") > 0).select("seq_id", "seq", F.explode(F.sequence(F.lit(0), n - 1)).alias("_k"))
    pieces = pieces.select("seq_id", (F.col("_k") * PIECE).alias("_from"), F.substring(F.col("seq"), F.col("_k") * PIECE + 1, F.lit(PIECE + depth - 1)).alias("_piece"), F.least(F.lit(PIECE), F.length("seq") - F.col("_k") * PIECE).alias("_own"))
    at = pieces.select("seq_id", "_from", "_piece", F.explode(F.sequence(F.lit(1), F.col("_own"))).alias("_p"))
    return at.select("seq_id", (F.col("_from") + F.col("_p") - 1).cast("int").alias("pos"), F.substring(F.col("_piece"), F.col("_p"), F.lit(depth)).alias("window"))


def suffix_ranks(sequences: DataFrame, depth: int) -> DataFrame:
    """seq_id, pos, rank (1-based) and lcp with the suffix above, by windows over lexical ranges of the first symbols.

    Ranks inside a range come from a window over it; the ranges' sizes add the rest.
    """
    from pyspark.sql import Window

    s = enumerate_suffixes(sequences, depth).withColumn("_key", F.substring("window", 1, 2))
    sizes = s.groupBy("_key").agg(F.count("*").alias("_n"))
    sizes = sizes.select("_key", F.coalesce(F.sum("_n").over(Window.orderBy("_key").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    w = Window.partitionBy("_key").orderBy("window", "seq_id", "pos")
    ranked = s.join(sizes, "_key").select("seq_id", "pos", "window", (F.col("_base") + F.row_number().over(w)).alias("rank"), F.lag("window").over(w).alias("_above"), "_key")
    tails = ranked.select(F.col("rank").alias("_r"), F.col("window").alias("_w"))
    edge = ranked.where("_above is null").join(tails, F.col("rank") - 1 == F.col("_r"), "left").select("rank", F.col("_w").alias("_edge"))
    full = ranked.join(edge, "rank", "left").withColumn("_above", F.coalesce("_above", "_edge"))
    return full.select("seq_id", "pos", F.col("rank").cast("bigint").alias("rank"), common_prefix(F.col("window"), F.col("_above")).alias("lcp"))


def common_prefix(a, b):
    """Length of the common prefix of two string columns (0 for null)."""
    size = F.least(F.length(a), F.length(b))
    by_char = F.array_position(F.zip_with(F.split(F.substring(a, F.lit(1), size), ""), F.split(F.substring(b, F.lit(1), size), ""), lambda x, y: x != y), F.lit(True))
    return F.coalesce(F.when(a.isNull() | b.isNull() | (size == 0), 0).when(by_char > 0, by_char - 1).otherwise(size), F.lit(0)).cast("int")
