"""The search with cells as rows: joins, windows and aggregates only, no Python in the loop.

Suitable for small corpora and as an independent check of the array engine. Each level joins the open
entries with the next symbols of the trie, fills the diagonal by lag, the skip chain as a running
maximum of value + gap * i, applies the three tests, and classifies entries by their maxima.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranked_align import bounds
from ranked_align.index.suffix import enumerate_suffixes
from ranked_align.scoring import ScoringScheme
from ranked_align.search.engine import Query
from ranked_align.session import checkpointed


def ranked_search(sequences: DataFrame, queries: list[Query], scheme: ScoringScheme) -> DataFrame:
    """query_id, seq_id, score, as the array engine gives them. Uniform linear gaps only."""
    spark = sequences.sparkSession
    if scheme.affine or len(set(scheme.skip_query)) > 1 or len(set(scheme.skip_target)) > 1:
        raise ValueError("the relational engine takes one linear gap score")
    gap_q, gap_t = int(-scheme.skip_query[1]), int(-scheme.skip_target[1])
    cells, rows, deep = [], [], 0
    for q in queries:
        start = bounds.seed(q.codes, scheme, q.min_score)
        if start is None:
            continue
        rest = bounds.rest_gain(q.codes, scheme)
        text = scheme.alphabet.text(q.codes)
        rows += [(q.query_id, i, text[i - 1] if i else None, int(rest[i]), q.min_score) for i in range(len(rest))]
        cells += [(q.query_id, "", i, 0 if start[i] == 0 else None) for i in range(len(rest))]
        deep = max(deep, bounds.depth(q.codes, scheme, q.min_score) + 1)
    out = spark.createDataFrame([], "query_id bigint, seq_id bigint, score int")
    if not cells:
        return out
    query = F.broadcast(spark.createDataFrame(rows, "query_id bigint, i int, a string, rest int, floor int"))
    pair = F.broadcast(scheme.frame(spark).withColumnRenamed("b", "symbol").withColumnRenamed("score", "s"))
    windows = checkpointed(enumerate_suffixes(sequences.select("seq_id", scheme.alphabet.fold(F.col("seq")).alias("seq")), deep))
    front = spark.createDataFrame(cells, "query_id bigint, path string, i int, g int").withColumn("best", F.lit(0))
    settled = []
    entry = Window.partitionBy("query_id", "path").orderBy("i")
    for d in range(1, deep + 1):
        arcs = windows.where(F.length("window") >= d - 1).select(F.substring("window", 1, d - 1).alias("path"), F.substring("window", d, 1).alias("symbol")).distinct()
        # A window that ends here is an end mark: the entry settles with what it has.
        moved = front.join(arcs, "path")
        ended = moved.where("symbol = ''").select("query_id", "path", "best", F.lit(True).alias("exact")).distinct()
        filled = moved.where("symbol <> ''").select("query_id", F.concat("path", "symbol").alias("path"), "symbol", "i", "g", "best")
        filled = filled.join(query, ["query_id", "i"]).join(pair, ["a", "symbol"], "left")
        base = F.greatest(F.lag("g").over(entry) + F.col("s"), F.col("g") - gap_t)
        filled = filled.withColumn("x", F.when(F.col("i") > 0, base))
        chain = F.max(F.col("x") + gap_q * F.col("i")).over(entry.rowsBetween(Window.unboundedPreceding, 0)) - gap_q * F.col("i")
        filled = filled.withColumn("g", F.when(F.col("i") > 0, chain))
        live = (F.col("g") > 0) & (F.col("g") + F.col("rest") >= F.col("floor")) & (F.col("g") + F.col("rest") > F.col("best"))
        filled = filled.withColumn("g", F.when(live, F.col("g")))
        whole = Window.partitionBy("query_id", "path")
        filled = filled.withColumn("best", F.greatest("best", F.coalesce(F.max("g").over(whole), F.lit(0))))
        filled = filled.withColumn("g", F.when(F.col("g") + F.col("rest") > F.col("best"), F.col("g")))
        filled = checkpointed(filled.withColumn("bound", F.coalesce(F.max(F.col("g") + F.col("rest")).over(whole), F.lit(-1))))
        done = filled.where((F.col("best") >= F.col("bound")) & (F.col("best") >= F.col("floor"))).select("query_id", "path", "best", F.lit(False).alias("exact")).distinct()
        floor = query.select("query_id", "floor").distinct()
        settled.append(checkpointed(done.unionByName(ended.join(floor, "query_id").where("best >= floor").select("query_id", "path", "best", "exact"))))
        front = filled.where((F.col("best") < F.col("bound")) & (F.col("bound") >= F.col("floor"))).select("query_id", "path", "i", "g", "best")
        if front.isEmpty():
            break
    for k, part in enumerate(settled):
        under = windows.withColumn("path", F.substring("window", 1, k + 1))
        prefix = part.where("not exact").join(under, "path").select("query_id", "seq_id", "best")
        ends = part.where("exact").join(windows.withColumnRenamed("window", "path"), "path").select("query_id", "seq_id", "best")
        out = out.unionByName(prefix.unionByName(ends).select("query_id", "seq_id", F.col("best").cast("int").alias("score")))
    return out.groupBy("query_id", "seq_id").agg(F.max("score").alias("score"))
