"""Tables with fixed schemas, and the sequence and query sets derived from them.

Every sequence source gives rows (seq_id BIGINT, seq STRING); null or empty sequences are dropped.
Ordered sources collect each entity's symbols in one shuffle on the entity's key.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "pages": "page_id bigint, url string, html string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the columns of known tables are cast to their fixed types."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name not in SCHEMAS:
        return df
    return df.select(*[F.col(c).cast(t).alias(c) for c, t in (x.strip().split() for x in SCHEMAS[name].split(","))])


def _ordered(df: DataFrame, key: str, order: list[str], symbol: Column) -> DataFrame:
    rows = df.select(F.col(key).cast("bigint").alias("seq_id"), F.struct(*order, symbol.alias("symbol")).alias("x")).where("x.symbol is not null")
    lists = rows.groupBy("seq_id").agg(F.array_sort(F.collect_list("x")).alias("x"))
    return lists.select("seq_id", F.array_join(F.transform("x", lambda v: v["symbol"]), "").alias("seq"))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user in order of time; one letter a type."""
    return _ordered(table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], F.substring("event_type", 1, 1))


def flags(spark: SparkSession, sf_dir: str, key: str = "l_suppkey") -> DataFrame:
    """Line items' return flag and status of each supplier or part in order of shipping, letters a to f."""
    both = F.concat("l_returnflag", "l_linestatus")
    code = F.element_at(F.create_map(*[F.lit(x) for k, v in (("AO", "a"), ("AF", "b"), ("RO", "c"), ("RF", "d"), ("NO", "e"), ("NF", "f")) for x in (k, v)]), both)
    return _ordered(table(spark, sf_dir, "lineitem"), key, ["l_shipdate", "l_orderkey", "l_linenumber"], code)


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Priorities (first digit) of each customer's orders in order of date."""
    return _ordered(table(spark, sf_dir, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], F.substring("o_orderpriority", 1, 1))


def names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("seq_id"), F.lower("p_name").alias("seq"))


def urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("seq_id"), F.lower("url").alias("seq"))


def folded(col: Column) -> Column:
    return F.regexp_replace(F.lower(col), "[^a-z]", "")


def documents(spark: SparkSession, sf_dir: str, first: int | None = None) -> DataFrame:
    """Folded document text, whole or its first symbols."""
    seq = folded(F.col("text"))
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("seq_id"), (F.substring(seq, 1, first) if first else seq).alias("seq"))
    return docs.where(F.length("seq") > 0)


def passages(spark: SparkSession, sf_dir: str, size: int = 400) -> DataFrame:
    """Folded documents cut into passages of `size` symbols; seq_id = doc_id * 2^24 + passage number (a string has fewer passages)."""
    docs = documents(spark, sf_dir)
    at = docs.select("seq_id", "seq", F.explode(F.sequence(F.lit(0), F.floor((F.length("seq") - 1) / size).cast("int"))).alias("k"))
    return at.select((F.shiftleft("seq_id", 24) + F.col("k")).alias("seq_id"), F.substring(F.col("seq"), F.col("k") * size + 1, F.lit(size)).alias("seq"))


def conversations(spark: SparkSession, sf_dir: str, role: str | None = None, first: int | None = None) -> DataFrame:
    rows = table(spark, sf_dir, "conversations")
    rows = rows.where(F.col("role") == role) if role else rows
    seq = folded(F.col("text"))
    return rows.select((F.col("conv_id") * 1000 + F.col("turn")).alias("seq_id"), (F.substring(seq, 1, first) if first else seq).alias("seq")).where(F.length("seq") > 0)


def page_text(spark: SparkSession, sf_dir: str, first: int | None = None) -> DataFrame:
    """Pages without scripts, styles and tags, folded."""
    bare = F.regexp_replace(F.regexp_replace(F.regexp_replace("html", r"(?is)<script.*?</script>", " "), r"(?is)<style.*?</style>", " "), r"(?s)<[^>]*>", " ")
    seq = folded(bare)
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("seq_id"), (F.substring(seq, 1, first) if first else seq).alias("seq")).where(F.length("seq") > 0)


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings as melodies: each component is one of eight steps a to h."""
    step = lambda x: F.chr(F.lit(97) + F.greatest(F.lit(0), F.least(F.lit(7), F.floor((x.cast("double") + 0.32) / 0.08).cast("int"))))
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("seq_id"), F.array_join(F.transform("embedding", step), "").alias("seq"))


def motifs(spark: SparkSession, sf_dir: str, limit: int = 100) -> DataFrame:
    """The query set: query_id, q, m, cut from folded benchmark text by the rule in FIXTURES.md."""
    b = table(spark, sf_dir, "benchmark").select("item_id", folded(F.col("text")).alias("t"), F.explode(F.sequence(F.lit(0), F.lit(2))).alias("j"))
    b = b.withColumn("query_id", F.col("item_id") * 3 + F.col("j")).where(F.col("query_id") < limit)
    u = (F.col("item_id") * 37 + F.col("j") * 61) % 100
    b = b.withColumn("m", (6 + F.floor(50 * u * u * u * u / F.lit(96059601))).cast("int"))
    start = (F.col("item_id") * 13 + F.col("j") * 29) % (F.length("t") - F.col("m") + 1)
    return b.select("query_id", F.substring(F.col("t"), (start + 1).cast("int"), F.col("m")).alias("q"), "m")


def slices(sequences: DataFrame, cuts: list[tuple[int, int, int, int]], alphabet: str = "", flip: int | None = None) -> DataFrame:
    """Queries cut from sequences: (query_id, seq_id, start, length); flip: this offset moves to the next letter of the alphabet."""
    spark = sequences.sparkSession
    want = spark.createDataFrame(cuts, "query_id bigint, seq_id bigint, start int, length int")
    rows = sequences.join(F.broadcast(want), "seq_id").select("query_id", F.substring(F.col("seq"), F.col("start") + 1, F.col("length")).alias("q"))
    if flip is None:
        return rows
    moved = F.translate(F.substring(F.col("q"), flip + 1, 1), alphabet, alphabet[1:] + alphabet[0])
    return rows.select("query_id", F.concat(F.substring("q", 1, flip), moved, F.substring(F.col("q"), flip + 2, 1000)).alias("q"))


def length_class(m: Column, short: int = 15) -> Column:
    """Short or long: under 20 symbols for nucleotides, under 15 for proteins."""
    return F.when(m < short, "short").otherwise("long")
