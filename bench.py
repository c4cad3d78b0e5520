"""Headline timings: exact index search against the full matrix and the heuristic, and the operators' keys.

Prints one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the local cores.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH")]))
sys.path.insert(0, ROOT)

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from ranked_align.index import build  # noqa: E402
from ranked_align.operators import full_dp, metrics, word_seed  # noqa: E402
from ranked_align.plans import queries as catalogue  # noqa: E402
from ranked_align.search import online, shardlocal  # noqa: E402
from ranked_align.search.engine import Query  # noqa: E402
from ranked_align.session import ship  # noqa: E402
from ranked_align.sources import tables as T  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
KEYS = ["names_ranked", "events_ranked", "orders_ranked", "part_flags_ranked", "supplier_flags_ranked", "urls_ranked", "melody_ranked", "motif_exact_whole", "motif_near_whole", "exact_find_docs", "kgram_histogram", "seed_hits_events", "hits_by_nation", "tumbling_alignment"]


def drain(df) -> float:
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def main() -> None:
    tmp = tempfile.mkdtemp(prefix="bench-")
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", str(CPUS)).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", f"file://{tmp}/checkpoints").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    ship(spark)
    times: dict[str, float] = {}
    facts: dict[str, object] = {}

    scheme, queries, model, n = catalogue.passage_setup(spark, SF)
    passages = T.passages(spark, SF).repartition(2 * CPUS, "seq_id").cache()
    facts["symbols"], facts["passages"] = n, passages.count()

    path = f"{tmp}/index"
    began = time.time()
    build.write(build.by_sequence(passages, scheme.alphabet), path)
    times["index_build"] = time.time() - began
    index = build.read(spark, path).cache()
    index.count()
    space = {r.component: r for r in build.space(index).collect()}
    facts["bytes_per_symbol"] = round(space["total"].bytes_per_symbol, 2)

    # E = 20000 and E = 1, both scaled by the corpus size against 40M symbols.
    for name, e in (("e20000", 20000.0), ("e1", 1.0)):
        part = [Query(q.query_id, q.codes, min(len(q.codes), model.min_score(e * n / 40e6, len(q.codes), n))) for q in queries]
        times[f"ranked_{name}"] = drain(shardlocal.ranked_search(index, part, scheme))
        times[f"full_dp_{name}"] = drain(full_dp.score(passages, part, scheme))
        times[f"word_seed_{name}"] = drain(word_seed.search(passages, part, scheme, 3, drop=5))
        exact = shardlocal.ranked_search(index, part, scheme).cache()
        facts[f"hits_{name}"] = exact.count()
        facts[f"speedup_{name}"] = round(times[f"full_dp_{name}"] / times[f"ranked_{name}"], 2)
        work = metrics.columns(index, part, scheme, n).agg(F.avg("share"), F.max("share")).first()
        facts[f"column_share_{name}"] = [round(work[0], 4), round(work[1], 4)]
        extra = metrics.extra_pct(exact, word_seed.search(passages, part, scheme, 3, drop=5)).agg(F.avg("extra_pct")).first()[0]
        facts[f"extra_pct_{name}"] = None if extra is None else round(extra, 2)
        exact.unpersist()

    # Strong answers: within a quarter of the best possible score, as a peptide search would ask.
    strong = [Query(q.query_id, q.codes, max(1, -(-3 * len(q.codes) // 4))) for q in queries]
    times["ranked_strong"] = drain(shardlocal.ranked_search(index, strong, scheme))
    times["full_dp_strong"] = drain(full_dp.score(passages, strong, scheme))
    facts["speedup_strong"] = round(times["full_dp_strong"] / times["ranked_strong"], 2)
    work = metrics.columns(index, strong, scheme, n).agg(F.avg("share"), F.max("share")).first()
    facts["column_share_strong"] = [round(work[0], 4), round(work[1], 4)]

    one = [q for q in queries if q.query_id == 1]
    began, marks = time.time(), {}
    for row in online.iterate(index, one, scheme, 100):
        if row["rank"] in (1, 10, 40, 100):
            marks[str(row["rank"])] = round(time.time() - began, 3)
    facts["seconds_to_answer"] = marks

    by_m: dict[int, list[Query]] = {}
    for q in queries:
        by_m.setdefault(len(q.codes), []).append(q)
    log = []
    for m in sorted(by_m):
        part = by_m[m]
        log += [("ranked", part[0].query_id, m, drain(shardlocal.ranked_search(index, part, scheme)) / len(part)), ("full_dp", part[0].query_id, m, drain(full_dp.score(passages, part, scheme)) / len(part))]
    facts["seconds_by_length"] = [[r.engine, r.m, round(r.mean_s, 4)] for r in metrics.time_by_length(spark.createDataFrame(log, "engine string, query_id bigint, m int, s double")).orderBy("m", "engine").collect()]

    passages.unpersist()
    index.unpersist()
    for key in KEYS:
        times[key] = drain(catalogue.QUERIES[key](spark, SF))
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in times.items()}, "sf": SF, "facts": facts}))
    spark.stop()


if __name__ == "__main__":
    main()
