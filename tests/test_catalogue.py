"""Every key runs; keys with SQL equal DuckDB's answer on the smallest tables."""

import duckdb
import pandas as pd
import pytest

from ranked_align.plans import queries as catalogue
from ranked_align.session import ship

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    c.execute("SET TimeZone='UTC'")
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(frame, cols):
    def value(x):
        if not isinstance(x, (list, dict)) and pd.isna(x):
            return None
        return round(x, 7) if isinstance(x, float) else str(x) if hasattr(x, "isoformat") else x

    return sorted((tuple(value(x) for x in r) for r in frame[cols].astype(object).itertuples(index=False, name=None)), key=repr)


@pytest.mark.parametrize("name", sorted(catalogue.QUERIES))
def test_key(spark, con, sf, name):
    got = catalogue.QUERIES[name](ship(spark), sf).toPandas()
    if name not in catalogue.ORACLE:
        assert len(got)
        return
    want = con.execute(catalogue.ORACLE[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    assert plain(got, cols) == plain(want, cols)


def test_exact_engines_agree_on_passages(spark, sf):
    from ranked_align.operators import full_dp, metrics
    from ranked_align.search import shardlocal
    from ranked_align.sources import tables as T

    s, q, _, n = catalogue.passage_setup(ship(spark), sf)
    index = catalogue.passage_index(spark, sf)
    a, b = shardlocal.ranked_search(index, q, s), full_dp.score(T.passages(spark, sf), q, s)
    assert metrics.same_hits(a, b).count() == 0 and a.count() > 0
    share = metrics.columns(index, q, s, n).toPandas().share
    assert 0 < share.mean() < 0.5
    from ranked_align.operators import report

    assert metrics.unsorted(report.rank(a)).count() == 0


def test_whole_documents_keep_a_match_across_passages(spark, sf, tmp_path):
    from pyspark.sql import functions as F

    from ranked_align.operators import metrics
    from ranked_align.sources import tables as T

    long = T.motifs(ship(spark), sf).orderBy(F.desc("m"), "query_id").first()
    docs = T.table(spark, sf, "documents").select("doc_id", "text", "lang", "source", "n_chars")
    text = "z" * (400 - long.m // 2) + long.q
    docs.unionByName(spark.createDataFrame([(9_000_000, text, "en", "a", len(text))], docs.schema)).write.parquet(f"{tmp_path}/documents.parquet")
    T.table(spark, sf, "benchmark").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = catalogue.QUERIES["motif_ranked_whole"](spark, str(tmp_path)).cache()
    assert [r.score for r in got.where(f"query_id = {long.query_id} and seq_id = 9000000").collect()] == [long.m]
    assert metrics.same_hits(got, catalogue.QUERIES["motif_full_dp_whole"](spark, str(tmp_path))).count() == 0


def test_passages_of_a_very_long_document_have_own_ids(spark, tmp_path):
    from ranked_align.sources import tables as T

    rows = [(1, "ab" * 200_200, "en", "a", 400_400), (2, "cd", "en", "a", 2)]
    spark.createDataFrame(rows, T.SCHEMAS["documents"]).write.parquet(f"{tmp_path}/documents.parquet")
    ids = [r.seq_id for r in T.passages(spark, str(tmp_path)).collect()]
    assert len(ids) == len(set(ids)) == 1002


def test_entry_points(spark, sf):
    import __spark_entry__ as entry

    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names) and entry.entry(spark).count() > 0


def test_imports_without_the_llm_folder(tmp_path):
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "ranked_align", tmp_path / "ranked_align", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; n = e.queries(); assert n and not any(k.startswith('op') and k[2].isdigit() or k == 'pipeline' for k in n); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)} | {k: v for k, v in __import__("os").environ.items() if k in ("JAVA_HOME", "HOME")})
