"""Helpers on the plan side: size estimates, bucket counts, shared checkpoints."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The least 64-bit integer; stands for a null id where ids are ordered.
LOWEST = -(2**63)


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of the size of a plan (file sizes for a scan); starts no job."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def bucket_count(df: DataFrame, bytes_each: int = 4 << 20, least: int = 256, most: int = 1 << 20) -> int:
    """Number of hash buckets that keeps one bucket near `bytes_each`; grows with the input."""
    return int(min(most, max(least, plan_bytes(df) // bytes_each)))


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder that the cluster names; a folder of the warehouse, which is shared too, where none is set."""
    return spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """Checkpoint into the shared folder, so that a lost executor costs no recomputation chain."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint(eager)


def small(df: DataFrame, rows: int) -> DataFrame:
    """A checkpointed df, marked for broadcast if it has at most `rows` rows; beyond that the join shuffles."""
    return F.broadcast(df) if df.count() <= rows else df


def ordered_id(name: str = "doc_id") -> Column:
    """An id as a BIGINT that sorts nulls first."""
    return F.coalesce(F.col(name).cast("bigint"), F.lit(LOWEST))


def documents(spark: SparkSession, sf_dir: str, name: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
