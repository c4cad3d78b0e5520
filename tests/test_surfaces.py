"""Functions, relations, files, index forms, online paging and streams."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from ranked_align import scoring
from ranked_align.alphabet import EVENTS, LETTERS, WORDS
from ranked_align.api import Corpus
from ranked_align.functions import register as R
from ranked_align.index import build, layout, partition
from ranked_align.operators import full_dp, metrics, relations, report
from ranked_align.search import exact, online, shardlocal
from ranked_align.search.engine import Query
from ranked_align.session import ship
from ranked_align.sources import files
from ranked_align.sources import tables as T
from ranked_align.streaming import streams, windows

S = scoring.unit(EVENTS, 2, -1, -2)


@pytest.fixture(scope="module")
def events(spark, sf):
    return T.events(ship(spark), sf).cache()


@pytest.fixture(scope="module")
def queries(spark, sf):
    return [Query(k, EVENTS.codes(t), 9) for k, t in enumerate(("vcpvec", "eepsvc", "ccvvpps"))]


def rows(df):
    return sorted((r.query_id, r.seq_id, r.score) for r in df.collect())


def test_index_round_trip_and_space(spark, events, queries, tmp_path):
    index = build.by_sequence(events.repartition(2), EVENTS, 64, 300)
    build.write(index, str(tmp_path / "ix"))
    again = build.read(spark, str(tmp_path / "ix"))
    assert again.count() > 2 and rows(shardlocal.ranked_search(again, queries, S)) == rows(full_dp.score(events, queries, S))
    assert {r.component for r in build.space(again).collect()} >= {"codes", "total"}
    pruned = again.where("shard = 0")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(shard" in pruned


def test_layout_tables(spark, events):
    index = build.by_sequence(events.limit(3).coalesce(1), EVENTS)
    raw = layout.raw_nodes(index).cache()
    nodes, leaves = layout.level_order(raw), layout.leaves(raw)
    shape = layout.shape(raw).first()
    assert nodes.count() == shape.inner_nodes and leaves.count() == shape.leaves
    assert nodes.where("last_sibling").count() >= 1 and nodes.where("parent >= node_no and node_no > 0").count() == 0
    assert layout.clustered_leaves(raw).count() == shape.leaves
    assert layout.symbols(index, 64).agg(F.sum(F.octet_length("codes"))).first()[0] == index.select(F.octet_length("codes")).first()[0]


def test_fixed_prefix_partitions_hold_whole_prefixes(spark, events):
    parts = partition.fixed_prefix(events, 2, 8).withColumn("p", F.spark_partition_id())
    assert parts.groupBy("prefix").agg(F.count_distinct("p").alias("n")).where("n > 1").count() == 0


def test_online_pages(spark, events, queries):
    index = build.by_sequence(events, EVENTS).cache()
    all_hits = shardlocal.ranked_search(index, queries, S)
    got = list(online.iterate(index, queries, S, 5))
    want = report.rank(all_hits).where("rank <= 5")
    assert sorted((r.query_id, r["rank"], r.seq_id, r.score) for r in got) == sorted((r.query_id, r["rank"], r.seq_id, r.score) for r in want.collect())
    first, second = online.page(all_hits, 2), online.page(all_hits, 2, 2)
    assert first.join(second, ["query_id", "seq_id"]).count() == 0
    curve = metrics.emission(index, queries[0], S).collect()
    assert [r.score for r in curve] == sorted((r.score for r in curve), reverse=True)


def test_reports(spark, events, queries):
    index = build.by_sequence(events, EVENTS)
    best = {(r.query_id, r.seq_id): r.score for r in shardlocal.ranked_search(index, queries, S).collect()}
    places = report.all_occurrences(index, queries, S)
    assert {(r.query_id, r.seq_id): r.s for r in places.groupBy("query_id", "seq_id").agg(F.max("score").alias("s")).collect()} == best
    ranks = build.by_sequence(events, EVENTS).count()
    assert ranks and report.all_paths(index, queries, S).count() > 0
    for r in full_dp.align(shardlocal.ranked_search(index, queries, S), events, queries, S).collect():
        q = len(r.ops) - r.ops.count("d")
        t = len(r.ops) - r.ops.count("i")
        assert (r.q_end - r.q_start, r.t_end - r.t_start) == (q, t)
        assert 2 * r.ops.count("=") - r.ops.count("x") - 2 * (r.ops.count("d") + r.ops.count("i")) == r.score


def test_sql_functions(spark):
    ship(spark)
    R.register(spark, scoring.unit(LETTERS))
    assert spark.sql("SELECT local_score('hello', 'yellow') s").first().s == 4
    ops = spark.sql("SELECT * FROM align_ops('abcd', 'abxcd')").collect()
    assert [r.op for r in ops] == ["=", "=", "d", "=", "="] and ops[2].q_pos is None
    hits = spark.createDataFrame([(1, 5, 7), (1, 2, 7), (1, 9, 3)], "query_id int, seq_id long, score int")
    assert hits.groupBy("query_id").agg(R.best_hit(F.col("score"), F.col("seq_id")).alias("b")).first().b == 2
    best = R.best_hits(hits, 2)
    assert [x.seq_id for x in best.first().best] == [2, 5] and "WindowGroupLimit" in best._jdf.queryExecution().executedPlan().toString()


def test_relations(spark):
    t = lambda s: dt.datetime(2024, 1, 1, 0, 0, s)
    left = spark.createDataFrame([(1, t(5)), (1, t(1)), (2, t(5))], "k int, ts timestamp")
    right = spark.createDataFrame([(1, t(1), "a"), (1, t(4), "b"), (1, t(6), "c")], "k int, rt timestamp, v string")
    got = {(r.k, r.ts.second): r.last_v for r in relations.as_of(left, right, "k", "ts", "rt", "v").collect()}
    assert got == {(1, 5): "b", (1, 1): "a", (2, 5): None}
    pairs = {(r.ts.second, r.v) for r in relations.within(left, right, "k", "ts", "rt", 3).collect()}
    assert pairs == {(1, "a"), (1, "b"), (5, "c")}
    intervals = spark.createDataFrame([(0, 0, 3, 5000, 4)], "query_id long, shard int, lo long, hi long, score int")
    ranks = spark.range(6000).selectExpr("0 shard", "id rank", "id seq_id", "0 pos")
    assert relations.leaves_under(intervals, ranks).count() == 4997
    swept = spark.createDataFrame([(1.0, 0, 6, 2), (10.0, 0, 6, 5)], "e double, query_id long, m int, hits long")
    assert relations.sweep_table(swept, [1.0, 10.0]).first().e_10 == 5
    a, b = spark.createDataFrame([(0, 1, 5)], "query_id long, seq_id long, score int"), spark.createDataFrame([(0, 2, 4)], "query_id long, seq_id long, score int")
    assert relations.side_by_side(a, b).count() == 2


def test_files(spark, tmp_path):
    (tmp_path / "a.fa").write_text(">s1 first one\nACGT\nAC\n>s2\nGG\n")
    got = {r.name: (r.description, r.seq) for r in files.read_records(spark, str(tmp_path / "a.fa")).collect()}
    assert got == {"s1": ("first one", "ACGTAC"), "s2": ("", "GG")}
    (tmp_path / "m.csv").write_text("# scores\na,a,2\na,b,-1\nb,a,-1\nb,b,3\n")
    from ranked_align.alphabet import Alphabet

    s = scoring.from_rows(Alphabet("ab"), files.read_matrix(spark, str(tmp_path / "m.csv")))
    assert s.pair[2, 2] == 3 and s.pair[1, 2] == -1
    files.write_hits(spark.createDataFrame([(0, 1, 5)], "query_id long, seq_id long, score int"), str(tmp_path / "h"))
    assert spark.read.parquet(str(tmp_path / "h")).count() == 1


def test_log_odds(spark):
    from ranked_align.alphabet import Alphabet

    pairs = spark.createDataFrame([("a", "a")] * 50 + [("b", "b")] * 50 + [("a", "b")] * 5, "a string, b string")
    s = scoring.log_odds(Alphabet("ab"), pairs)
    assert s.pair[1, 1] > 0 > s.pair[1, 2] == s.pair[2, 1]


def test_encode_and_exact(spark):
    df = spark.createDataFrame([("ab c?",)], "t string")
    assert WORDS.encode(df, "t").first().codes == [2, 3, 1, 4]
    texts = spark.createDataFrame([(1, "xx abc abc"), (2, "none"), (3, None)], "doc_id long, text string")
    got = exact.contains(texts, spark.createDataFrame([(7, "abc"), (8, None)], "item_id long, text string")).collect()
    assert [(r.item_id, r.doc_id, r.pos) for r in got] == [(7, 1, 4)]


def test_corpus_api(spark, events, tmp_path):
    c = Corpus(spark, events, S).save(str(tmp_path / "c"))
    q = c.queries(["vcpvec"], min_score=8)
    assert rows(c.search(q)) == rows(c.full_dp(q)) and rows(c.word_seed(q)) == sorted(set(rows(c.word_seed(q))))
    assert c.explain(c.search(q, 3), q).count() >= 3 and next(c.iterate(q, 1))["rank"] == 1
    with pytest.raises(ValueError):
        c.queries(["vc"])
    with pytest.raises(ValueError):
        c.queries([""], 3)


def test_pieces_of_long_sequences(spark, queries):
    import random

    rng = random.Random(1)
    seqs = spark.createDataFrame([(k, "".join(rng.choice("cepsv") for _ in range(n))) for k, n in enumerate((500, 20, 333))], "seq_id long, seq string")
    cut = full_dp.chunk(seqs, queries, S, 100)
    assert cut.count() > 3 and rows(report.best_per_sequence(full_dp.score(cut, queries, S))) == rows(full_dp.score(seqs, queries, S))
    assert rows(full_dp.score_sql(seqs, queries, S)) == rows(full_dp.score(seqs, queries, S))


# --- streams -------------------------------------------------------------------------------------------

def drain(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    q.processAllAvailable()
    q.stop()
    return df.sparkSession.table(name)


def test_standing_queries_and_growing_index(spark, events, queries, tmp_path):
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = streams.read_sequences(spark, str(tmp_path / "in"), "seq_id bigint, seq string")
    want = rows(full_dp.score(events, queries, S))
    assert rows(drain(streams.standing(stream, queries, S), "standing")) == want
    q = streams.into_index(stream, str(tmp_path / "ix"), S, str(tmp_path / "ck")).start()
    q.processAllAvailable()
    q.stop()
    index = spark.read.parquet(str(tmp_path / "ix")).drop("batch")
    assert rows(shardlocal.ranked_search(index, queries, S)) == want
    found = []
    spark.createDataFrame([(0, "vcpvec", 9)], "query_id bigint, q string, min_score int").write.parquet(str(tmp_path / "q"))
    asked = spark.readStream.schema("query_id bigint, q string, min_score int").parquet(str(tmp_path / "q"))
    q = streams.search_stream(asked, index, S, lambda hits, n: found.extend(rows(hits)), str(tmp_path / "ck2")).start()
    q.processAllAvailable()
    q.stop()
    assert found == [r for r in want if r[0] == 0]


def test_windows_stream_equals_batch(spark, sf, tmp_path):
    raw = T.table(spark, sf, "events")
    raw.repartitionByRange(3, "ts").write.parquet(str(tmp_path / "ev"))
    stream = spark.readStream.schema(raw.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "ev"))
    key = lambda df: {(r.user_id, r.window_start): r.score for r in df.collect()}
    batch = key(windows.windowed(raw, "5 days"))
    got = key(drain(windows.windowed(stream, "5 days", delay="40 days"), "tumbling", "complete"))
    assert got == batch


def test_running_scores_wait_for_late_symbols(spark, sf, tmp_path):
    raw = T.table(spark, sf, "events").where("user_id < 5")
    raw.repartition(4).write.parquet(str(tmp_path / "ev"))  # out of order on purpose
    import time

    time.sleep(1.1)  # files are read in order of time; the last one moves the watermark past all others
    raw.limit(1).withColumn("ts", F.lit(dt.datetime(2030, 1, 1)).cast("timestamp_ntz")).withColumn("user_id", F.lit(99).cast("bigint")).write.mode("append").parquet(str(tmp_path / "ev"))
    stream = spark.readStream.schema(raw.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "ev"))
    q = Query(0, EVENTS.codes(windows.PATTERN), 1)
    got = drain(streams.running_scores(stream, q, S, "40 days"), "running", "update")
    seqs = T._ordered(raw, "user_id", ["ts", "event_id"], F.substring("event_type", 1, 1))
    want = {r.seq_id: r.score for r in full_dp.score(seqs, [q], S).collect()}
    best = {r.user_id: r.b for r in got.groupBy("user_id").agg(F.max("best").alias("b")).collect()}
    assert best == want and got.agg(F.sum("n")).first()[0] >= raw.count()


def test_once_drops_repeated_documents(spark, tmp_path):
    t = dt.datetime(2024, 1, 1)
    df = spark.createDataFrame([(1, t), (1, t), (2, t)], "doc_id long, ts timestamp")
    df.write.parquet(str(tmp_path / "d"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "d"))
    assert drain(streams.once(stream, "doc_id", "ts", "1 day"), "once").count() == 2


@pytest.fixture(scope="module")
def many_events(spark, tmp_path_factory):
    """More symbols than a common shard holds, and two users alike for longer than the common order."""
    path = tmp_path_factory.mktemp("many")
    kinds = F.array(*map(F.lit, ("view", "click", "purchase", "error", "signup")))
    users = spark.range(2_100_000).select("id", (F.col("id") % 21_000).alias("user_id"), F.floor(F.col("id") / 21_000).alias("k"))
    rows = users.select(F.col("id").alias("event_id"), F.timestamp_seconds("k").alias("ts"), "user_id", kinds[(F.pmod(F.xxhash64(F.col("user_id") % 7, "k"), F.lit(5))).cast("int")].alias("event_type"))
    long = spark.range(402).select((F.col("id") + 3_000_000).alias("event_id"), F.timestamp_seconds(F.floor(F.col("id") / 2)).alias("ts"), (30_000 + F.col("id") % 2).alias("user_id"), F.when(F.col("id") == 400, "click").when(F.col("id") == 401, "error").otherwise("view").alias("event_type"))
    rows.unionByName(long).write.parquet(f"{path}/events.parquet")
    return str(path)


@pytest.mark.parametrize("name", ["leaf_layout", "symbol_blocks"])
def test_layouts_of_a_text_over_one_shards_size(spark, many_events, name):
    import duckdb

    from ranked_align.plans import queries as catalogue

    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{many_events}/events.parquet/*.parquet'")
    got = catalogue.QUERIES[name](ship(spark), many_events)
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({catalogue.ORACLE[name]})").fetchall()
    assert sorted(want) == sorted(tuple(r) for r in got.collect())


def test_raw_nodes_are_the_nodes_of_the_tree(spark, events):
    from ranked_align.index.tree import ShardIndex

    index = build.by_sequence(events.limit(20).coalesce(1), EVENTS, 24)
    row = index.first().asDict()
    ix = ShardIndex.unpack({k: bytes(v) if isinstance(v, bytearray) else v for k, v in row.items()})
    got = {r.node_no: r for r in layout.raw_nodes(index).collect()}
    want = ix.nodes()
    assert len(got) == len(want)
    for w in want:
        r = got[w["node_no"]]
        assert all(getattr(r, k) == v for k, v in w.items())
        size = [int((ix.seq == s).sum()) for s in set(ix.seq[w["lo"]:w["hi"]].tolist())]
        assert (r.min_len, r.max_len) == (min(size), max(size))


def test_expression_aligns_equal_texts_once(spark):
    seqs = spark.createDataFrame([(1, "vcpv"), (2, "vcpv"), (3, None), (4, "vce")], "seq_id bigint, seq string")
    got = full_dp.score_sql(seqs, [Query(0, EVENTS.codes("vcp"), 4)], S)
    assert rows(got) == [(0, 1, 6), (0, 2, 6), (0, 4, 4)]
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate [seq" in plan


@pytest.mark.parametrize("name", ["example_full_dp", "example_trace"])
def test_examples_come_from_the_events(spark, tmp_path, name):
    import duckdb

    from ranked_align.plans import queries as catalogue

    words = {"v": "view", "c": "click", "p": "purchase", "e": "error", "s": "signup"}
    seqs = {1: "vcpes", 2: "cpvcpeps", 3: "cps"}
    made = [(u * 100 + k, dt.datetime(2024, 1, 1, 0, 0, k), u, words[x]) for u, t in seqs.items() for k, x in enumerate(t)]
    spark.createDataFrame(made, "event_id bigint, ts timestamp, user_id bigint, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got = catalogue.QUERIES[name](ship(spark), str(tmp_path))
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({catalogue.ORACLE[name]})").fetchall()
    assert sorted(want) == sorted(tuple(r) for r in got.collect())
    if name == "example_trace":
        assert {r.path for r in got.collect()} == {"vcpe", "cp", "p", "e", "s"}
    else:
        assert got.count() == 4 * sum(map(len, seqs.values())) and got.where("seq_id = 1 and i = 4 and j = 4").first().g == 4


def test_sweep_searches_all_thresholds_together(spark, events, queries):
    from ranked_align.stats import ChanceModel

    index, model = build.by_sequence(events.coalesce(1), EVENTS, 128, 2_000).cache(), ChanceModel(0.7, 0.1)
    es = [1.0, 50.0, 1e9]
    got = {(r.e, r.query_id): r for r in metrics.sweep_e(index, queries, S, model, 10_000, es).collect()}
    assert len(got) == len(es) * len(queries)
    for e in es:
        part = [Query(q.query_id, q.codes, model.min_score(e, len(q.codes), 10_000)) for q in queries]
        hits = {r.query_id: r["count"] for r in shardlocal.ranked_search(index, part, S).groupBy("query_id").count().collect()}
        work = {r.query_id: r.columns for r in shardlocal.counted(index, part, S).collect()}
        for q in part:
            r = got[e, q.query_id]
            assert (r.m, r.min_score, r.hits, r.columns) == (len(q.codes), q.min_score, hits.get(q.query_id, 0), work.get(q.query_id, 0))
    reads = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("InMemoryRelation")
    assert reads(metrics.sweep_e(index, queries, S, model, 10_000, es)) == reads(index)  # one search
