import random

import corpus_pipeline as cp
from tests.llm.test_dedup import brute_components
from ranked_align.llm import decontaminate, language, mixing


def test_stages_follow_each_other(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    before = docs
    for k, (name, stage) in enumerate(cp.STAGES):
        after = stage(spark, before, sf).cache()
        if k < len(cp.STAGES) - 1:
            assert after.columns == columns
        if name == "language":
            assert {r.doc_id for r in after.collect()} == {r.doc_id for r in language.identify(before).collect() if r.clear}
        if name == "near_dedup":
            low = brute_components([(r.doc_id, r.text) for r in before.collect()], 5, 80)
            assert sorted(r.doc_id for r in after.collect()) == sorted(d for d, (_, c) in low.items() if c == d)
        if name == "decontaminate":
            bad = {r.doc_id for r in decontaminate.contaminated(before, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
            assert bad and {r.doc_id for r in after.collect()} == {r.doc_id for r in before.collect()} - bad
        if name == "mix":
            count = {}
            for r in after.collect():
                count[r.doc_id] = count.get(r.doc_id, 0) + 1
            for r in mixing.plan(before).collect():
                assert abs(count.get(r.doc_id, 0) * r["size"] - r.taken) <= r["size"] / 2
        if name == "shard":
            sizes = after.groupBy("shard").count().toPandas()["count"]
            assert after.count() == before.count() and sizes.max() - sizes.min() <= 1
        before = after
    assert cp.run(spark, sf).count() == before.count()
    assert [n for n, _ in cp.STAGES] == ["language", "near_dedup", "decontaminate", "mix", "shard"] and cp.ORACLE_SQL is None


def test_language_stage_rejects_gibberish(spark, sf):
    rng = random.Random(4)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    noise = [" ".join("".join(rng.choice("qzxjkvwpyb") for _ in range(rng.randint(2, 9))) for _ in range(60)) for _ in range(5)]
    foreign = ["Litwo ojczyzno moja ty jesteś jak zdrowie ile cię trzeba cenić ten tylko się dowie kto cię stracił", "Мой дядя самых честных правил когда не в шутку занемог он уважать себя заставил и лучше выдумать не мог"]
    more = spark.createDataFrame([(10_000 + k, t, None, None, len(t)) for k, t in enumerate([*noise, *foreign, "qzx", "123 !!"])], docs.schema)
    left = {r.doc_id for r in cp.identify_language(spark, docs.unionByName(more), sf).collect()}
    assert left & set(range(10_000, 10_009)) == {10_007}  # a few letters cannot be judged and stay
    assert len(left) >= 0.99 * docs.count()


def test_odd_and_empty_documents(spark, odd, empty, sf):
    docs = odd.selectExpr("doc_id", "text", "lang", "source", "cast(length(text) as bigint) n_chars")
    none = empty.selectExpr("doc_id", "text", "lang", "source", "cast(length(text) as bigint) n_chars")
    for name, stage in cp.STAGES:
        assert stage(spark, docs, sf).count() >= 0
        assert stage(spark, none, sf).count() == 0
