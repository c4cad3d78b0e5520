"""Public text formats: header + residue records, and score tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """Records of a header line after `>` and residue lines: name, description, seq. Read by any Spark file system."""
    text = spark.read.option("lineSep", ">").text(path).where(F.length(F.trim("value")) > 0)
    head = F.trim(F.substring_index("value", "\n", 1))
    body = F.when(F.instr("value", "\n") > 0, F.substring(F.col("value"), F.instr("value", "\n") + 1, F.length("value"))).otherwise("")
    return text.select(F.substring_index(head, " ", 1).alias("name"), F.when(F.instr(head, " ") > 0, F.substring(head, F.instr(head, " ") + 1, F.length(head))).otherwise("").alias("description"), F.regexp_replace(body, r"\s", "").alias("seq"))


def write_records(sequences: DataFrame, path: str) -> None:
    """One record for each row of (seq_id, seq)."""
    sequences.select(F.concat(F.lit(">"), F.col("seq_id").cast("string"), F.lit("\n"), F.col("seq"))).write.mode("overwrite").text(path)


def read_matrix(spark: SparkSession, path: str) -> DataFrame:
    """Rows (a, b, score) of a CSV score table."""
    return spark.read.schema("a string, b string, score int").option("comment", "#").csv(path)


def write_hits(hits: DataFrame, path: str) -> None:
    """Answers by query, each file sorted by falling score."""
    hits.repartition("query_id").sortWithinPartitions("query_id", F.desc("score"), "seq_id").write.mode("overwrite").parquet(path)
