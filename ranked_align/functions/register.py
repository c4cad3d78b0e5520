"""SQL functions: local_score (scalar), align_ops (table), ranked_search (table), and views.

Scores of text pairs use Arrow batches; operations of an alignment come one row each.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.udtf import UserDefinedTableFunction

from ranked_align import kernel
from ranked_align.scoring import ScoringScheme
from ranked_align.search import shardlocal


def local_score(scheme: ScoringScheme):
    """Pandas UDF (q, t) -> best local score; null for a null argument."""

    @F.pandas_udf("int")
    def score(q: pd.Series, t: pd.Series) -> pd.Series:
        import numpy as np

        def one(a, b):
            if a is None or b is None:
                return None
            x, y = scheme.alphabet.codes(a), scheme.alphabet.codes(b)
            if not len(x) or not len(y):
                return 0
            return int(kernel.full_scores(np.append(y, 0).astype(np.uint8), np.zeros(1, np.int64), x, scheme)[0])

        return pd.Series([one(a, b) for a, b in zip(q, t)], dtype="Int32")

    return score


def align_ops(scheme: ScoringScheme) -> UserDefinedTableFunction:
    """Table function (q, t) -> one row for each operation: step, op, q_pos, t_pos (0-based; null where a side is skipped)."""

    class Operations:
        def eval(self, q: str, t: str) -> Iterator[tuple]:
            if q is None or t is None:
                return
            _, i, _, j, _, ops = kernel.traceback(scheme.alphabet.codes(q), scheme.alphabet.codes(t), scheme)
            for step, op in enumerate(ops):
                yield step, op, None if op == "d" else i, None if op == "i" else j
                i += op != "d"
                j += op != "i"

    return F.udtf(Operations, returnType="step int, op string, q_pos int, t_pos int")


def best_hit(score: Column, seq_id: Column) -> Column:
    """Aggregate: sequence of the highest score, ties to the smaller id. A built-in, so it is summed before the shuffle."""
    return F.max_by(seq_id, F.struct(score, -seq_id))


def best_hits(hits: DataFrame, k: int, key: str = "query_id") -> DataFrame:
    """key and best, the k best (score, seq_id) of each key as an array, best first. Rows are cut to k of each key
    before the shuffle (a ranked window with a group limit), so no group is collected whole."""
    w = Window.partitionBy(key).orderBy(F.desc("score"), "seq_id")
    top = hits.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k)
    pairs = F.array_sort(F.collect_list(F.struct("_r", "score", "seq_id")))
    return top.groupBy(key).agg(F.transform(pairs, lambda x: F.struct(x["score"].alias("score"), x["seq_id"].alias("seq_id"))).alias("best"))


def register(spark: SparkSession, scheme: ScoringScheme, index: DataFrame | None = None) -> None:
    """local_score and align_ops for SQL; with an index also the table function ranked_search(q, min_score) over a view of it."""
    spark.udf.register("local_score", local_score(scheme))
    spark.udtf.register("align_ops", align_ops(scheme))
    if index is not None:
        index.createOrReplaceTempView("alignment_index")


def search_view(spark: SparkSession, name: str, queries: DataFrame, scheme: ScoringScheme) -> DataFrame:
    """A view of the answers of queries (query_id, q, min_score) over the registered index."""
    out = shardlocal.ranked_search(spark.table("alignment_index"), shardlocal.queries_of(queries, scheme), scheme)
    out.createOrReplaceTempView(name)
    return out
