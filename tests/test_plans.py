"""Plans and shard forms that hold at scale: no shuffle before indexing, pruned shards, cut sequences, split prefixes."""

import random

import pytest
from pyspark.sql import functions as F

from ranked_align import scoring
from ranked_align.alphabet import EVENTS, LETTERS
from ranked_align.index import build, partition
from ranked_align.operators import full_dp
from ranked_align.plans import queries as catalogue
from ranked_align.search import exact, router, shardlocal
from ranked_align.search.engine import Query
from ranked_align.session import checkpointed, ship
from ranked_align.sources import tables as T

S = scoring.unit(EVENTS, 2, -1, -2)


def rows(df):
    return sorted((r.query_id, r.seq_id, r.score) for r in df.collect())


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_large_inputs_are_not_shuffled_before_indexing(spark, sf, tmp_path):
    """With as many splits as tasks, indexing is a narrow pass, and shards follow the number of splits."""
    docs = T.table(ship(spark), sf, "documents")
    docs.repartition(40).write.parquet(f"{tmp_path}/documents.parquet")
    small = build.by_sequence(build.spread(T.documents(spark, sf), 1), LETTERS)
    assert "Exchange" in plan(small)
    old = spark.conf.get("spark.sql.files.maxPartitionBytes"), spark.conf.get("spark.sql.files.openCostInBytes")
    try:
        spark.conf.set("spark.sql.files.maxPartitionBytes", 8192)
        spark.conf.set("spark.sql.files.openCostInBytes", 1)
        large = build.by_sequence(build.spread(T.documents(spark, str(tmp_path))), LETTERS)
        assert "Exchange" not in plan(large) and large.rdd.getNumPartitions() >= 40
        assert large.count() > 20
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old[0])
        spark.conf.set("spark.sql.files.openCostInBytes", old[1])


def test_search_has_one_partial_shuffle_and_no_product(spark, sf):
    s = scoring.unit(EVENTS, 2, -1, -2)
    hits = shardlocal.ranked_search(build.by_sequence(T.events(ship(spark), sf), EVENTS), [Query(0, EVENTS.codes("vcpvec"), 9)], s)
    text = plan(hits)
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    assert text.count("partial_max(score") == 1
    scan = plan(T.documents(spark, sf).where("seq_id < 7"))
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in scan and "LessThan(doc_id,7)" in scan


def test_long_sequences_are_cut_with_overlap(spark):
    rng = random.Random(3)
    text = lambda n: "".join(rng.choice("cepsv") for _ in range(n))
    seqs = spark.createDataFrame([(k, text(n)) for k, n in enumerate((5000, 40, 1200, 999, 1000, 1001))], "seq_id long, seq string")
    queries = [Query(k, EVENTS.codes(text(8)), 10) for k in range(5)]
    index = build.by_sequence(ship(spark) and seqs.coalesce(1), EVENTS, 32, 1000).cache()
    assert index.count() >= 8 and index.agg(F.count_distinct("shard")).first()[0] == index.count()
    assert index.agg(F.sum("n_suffixes")).first()[0] == 5000 + 40 + 1200 + 999 + 1000 + 1001
    assert rows(shardlocal.ranked_search(index, queries, S)) == rows(full_dp.score(seqs, queries, S))
    places = {(r.query_id, r.seq_id, r.pos) for r in exact.find(index, [Query(k, EVENTS.codes(t), 1) for k, t in enumerate(("vcpv", "ee"))]).collect()}
    want = {(k, r.seq_id, p) for k, t in enumerate(("vcpv", "ee")) for r in seqs.collect() for p in range(len(r.seq)) if r.seq.startswith(t, p)}
    assert places == want and exact.find(index, [Query(0, EVENTS.codes("ee"), 1)]).count() == sum(k == 1 for k, *_ in want)


def test_heavy_prefixes_are_split(spark):
    """A corpus of one symbol: prefixes of any length stay heavy, so their suffixes are dealt to several shards."""
    seqs = spark.createDataFrame([(k, "c" * 60 + "ep"[k % 2]) for k in range(80)], "seq_id long, seq string")
    ranges = checkpointed(build.prefix_ranges(ship(spark) and seqs, EVENTS, 500, 1, 3))
    assert ranges.agg(F.max("parts")).first()[0] > 5
    index = build.by_prefix(seqs, EVENTS, 24, 500, 1, 3, ranges).cache()
    assert index.agg(F.max("n_suffixes")).first()[0] < 1500 and index.agg(F.sum("n_suffixes")).first()[0] == 80 * 61
    queries = [Query(0, EVENTS.codes("cccep"), 7), Query(1, EVENTS.codes("cep"), 4)]
    assert rows(shardlocal.ranked_search(index, queries, S)) == rows(full_dp.score(seqs, queries, S))


def test_router_loses_nothing_and_reads_less(spark, sf):
    seqs = T.events(ship(spark), sf)
    queries = [Query(k, EVENTS.codes(r.seq[5:13]), 14) for k, r in enumerate(seqs.orderBy("seq_id").limit(2).collect())]
    ranges = checkpointed(build.prefix_ranges(seqs, EVENTS, 20, 1, 5))
    index = checkpointed(build.by_prefix(seqs, EVENTS, 32, 20, 1, 5, ranges))
    routed = router.route(index, ranges, queries, S)
    assert rows(shardlocal.ranked_search(routed, queries, S)) == rows(full_dp.score(seqs, queries, S)) != []
    assert 0 < routed.count() < index.count()


def test_histogram_counts_every_place(spark):
    seqs = spark.createDataFrame([(1, "abab"), (2, "b"), (3, ""), (4, None)], "seq_id long, seq string")
    assert {(r.prefix, r.cnt) for r in partition.histogram(ship(spark) and seqs, 2).collect()} == {("ab", 2), ("ba", 1), ("b", 2)}
    with pytest.raises(ValueError):
        partition.histogram(seqs, 8)


def test_contains_equals_nested_loops(spark, sf):
    """The lookup by rolling hash against a nested-loop join of all pairs (small tables only)."""
    docs = T.table(ship(spark), sf, "documents").select("doc_id", "text").unionByName(spark.createDataFrame([(-1, "ä é déjà vu, déjà"), (-2, None), (-3, "")], "doc_id long, text string"))
    items = T.table(spark, sf, "benchmark").unionByName(spark.createDataFrame([(900, "déjà"), (901, "é"), (902, "re"), (903, None), (904, "déjà")], "item_id long, text string"))
    pairs = items.alias("b").crossJoin(docs.alias("d")).where("length(b.text) > 0 and contains(d.text, b.text)")
    want = {(r[0], r[1], r[2]) for r in pairs.select("b.item_id", "d.doc_id", F.expr("instr(d.text, b.text)")).collect()}
    for most in (64 << 20, 300):
        got = exact.contains(docs, items, most).collect()
        assert {(r.item_id, r.doc_id, r.pos) for r in got} == want and len(got) == len(want)


def test_first_answers_come_from_one_job(spark, sf):
    from ranked_align.search import online

    index = checkpointed(build.by_sequence(T.events(ship(spark), sf), EVENTS))
    q = [Query(0, EVENTS.codes("vcpvec"), 4)]
    best = rows(shardlocal.ranked_search(index, q, S))
    got = [(r["rank"], r.score) for r in online.iterate(index, q, S, 10)]
    assert [s for _, s in got] == sorted((s for *_, s in best), reverse=True)[:10] and [r for r, _ in got] == list(range(1, 11))


def test_every_workload_is_whole():
    import inspect

    text = inspect.getsource(catalogue)
    assert "documents(spark, d, 200)" not in text and ".repartition(" not in text and "query_id < 10" not in text
    assert len([k for k in catalogue.QUERIES if k not in catalogue.ORACLE]) <= 30


def test_schedules_are_counted_in_one_pass(spark, sf):
    """Each schedule's counts from one run over the index are those of its own run; nothing is stored for it."""
    index = build.by_sequence(T.events(ship(spark), sf), EVENTS)
    q = [Query(0, EVENTS.codes("vcpvec"), 4), Query(3, EVENTS.codes("vvcp"), 3)]
    all_of_them = shardlocal.counted(index, q, S, ("level", "best", "depth"))
    for schedule in ("level", "best", "depth"):
        own = {tuple(r) for r in shardlocal.counted(index, q, S, schedule).collect()}
        assert own == {tuple(r) for r in all_of_them.where(F.col("schedule") == schedule).drop("schedule").collect()} and len(own) == 2


def test_symbols_are_counted_by_batch(spark):
    from ranked_align.operators import metrics

    seqs = spark.createDataFrame([(1, "abca"), (2, ""), (3, None), (4, "é😀a")], "seq_id long, seq string")
    got = {r.symbol: r.n for r in metrics.symbol_counts(seqs).groupBy("symbol").agg(F.sum("cnt").alias("n")).collect()}
    assert got == {"a": 3, "b": 1, "c": 1, "é": 1, "😀": 1}


def test_pools_cover_every_shard(spark, sf):
    """Pools are simulated over all shards, each with its part of the blocks; the shards do not depend on how the input is split."""
    from ranked_align.index.tree import ShardIndex
    from ranked_align.operators import metrics

    seqs = T.events(ship(spark), sf).withColumn("shard", F.pmod("seq_id", F.lit(3)))
    q = [Query(0, EVENTS.codes("vcpvec"), 4), Query(3, EVENTS.codes("vvcp"), 3)]
    index = build.by_number(seqs, EVENTS)
    stored = index.orderBy("shard").collect()
    assert [r.shard for r in stored] == [0, 1, 2] and stored == build.by_number(seqs.repartition(7), EVENTS).orderBy("shard").collect()
    want: dict = {}
    for row in stored:
        ix = ShardIndex.unpack(row.asDict())
        requests = [(metrics.COMPONENTS[c], b) for _, ask, where in metrics.page_log(ix, q, S) for c, b in zip(ask.tolist(), where.tolist())]
        pool = max(16, (len(ix.codes) + 20 * len(ix)) // metrics.BLOCK) // 8
        for name, (r, h) in metrics.simulate_clock(iter(requests), pool).items():
            old = want.get(name, (0, 0, 0))
            want[name] = (old[0] + pool, old[1] + r, old[2] + h)
    got = metrics.clock_hits(index, q, S, (8, 1)).collect()
    assert {r.component: (r.pool_blocks, r.requests, r.hits) for r in got if r.part == 8} == want
    sweep = {r.part: r for r in metrics.pool_sweep(index, q, S).collect()}
    assert set(sweep) == {16, 8, 4, 2, 1} and sweep[1].vs_full == 1.0 and sweep[16].vs_full >= 1.0


def test_differing_counts_rows_of_both_sides_and_runs_each_search_once(spark):
    from ranked_align.operators import metrics

    def searched(rows):
        frame = spark.createDataFrame(rows, "query_id bigint, seq_id bigint, score int")
        return frame.mapInArrow(lambda batches: batches, frame.schema)

    a, b = [(1, 1, 5), (1, 2, 5), (2, 1, 7)], [(1, 1, 5), (1, 2, 6), (3, 9, 4)]
    for x, y in ((a, b), (b, a), (a, a), (a, []), ([], a), ([], [])):
        got = metrics.differing(searched(x), searched(y))
        assert [tuple(r) for r in got.collect()] == [(len(set(x) ^ set(y)), bool(x))]
        assert got.schema.simpleString() == "struct<differing:bigint,some:boolean>"
        assert got._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 2
