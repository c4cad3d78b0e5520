import hashlib
import itertools
import random
import re

import duckdb
import numpy as np
import pandas as pd
import pytest

from ranked_align.llm import decontaminate, fingerprint, language, mixing, pii, sharding, templates
from tests.llm.conftest import TEXTS


def table(spark, sf, name="documents"):
    return spark.read.parquet(f"{sf}/{name}.parquet")


def same_as_sql(df, sql, **frames):
    con = duckdb.connect()
    for name, frame in frames.items():
        con.register(name, frame)
    want = con.execute(sql).df()
    got = df.toPandas()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    key = lambda f: sorted((tuple(None if pd.isna(x) else float(x) if isinstance(x, float) else x for x in r) for r in f[cols].astype(object).itertuples(index=False, name=None)), key=repr)
    assert key(got) == key(want)


# --- decontamination ----------------------------------------------------------------------------

def seeds_of(item, doc, least):
    pairs = [(i, j) for i in range(len(item) - least + 1) for j in range(len(doc) - least + 1) if (item[i:i + least] == doc[j:j + least]).all()]
    return np.array(pairs, np.int64).reshape(-1, 2).T


def brute_tiles(item, doc, least):
    """Greedy string tiling as defined: scan all pairs of places for the longest match of unmarked words, mark it, repeat."""
    a, b, out = [False] * len(item), [False] * len(doc), []
    while True:
        best = (0, 0, 0)
        for i in range(len(item)):
            for j in range(len(doc)):
                n = 0
                while i + n < len(item) and j + n < len(doc) and item[i + n] == doc[j + n] and not a[i + n] and not b[j + n]:
                    n += 1
                if n > best[2]:
                    best = (i, j, n)
        if best[2] < least:
            return out
        i, j, n = best
        out.append(best)
        a[i:i + n], b[j:j + n] = [True] * n, [True] * n


def test_tiles_longest_first_without_overlap():
    item, doc = np.arange(20), np.concatenate([np.arange(8, 20), [99], np.arange(0, 8)])
    assert decontaminate.tile(item, doc, *seeds_of(item, doc, 5), 5) == [(8, 0, 12), (0, 13, 8)]


@pytest.mark.parametrize("seed", range(40))
def test_tiles_equal_the_defining_scan(seed):
    rng = np.random.default_rng(seed)
    item, doc = rng.integers(0, 2 + seed % 3, rng.integers(4, 25)), rng.integers(0, 2 + seed % 3, rng.integers(4, 60))
    if seed % 4 == 0:
        doc = np.concatenate([doc, item[len(item) // 2:], doc[:3], item[:len(item) // 2]])
    for least in (1, 2, 3):
        i, j = seeds_of(item, doc, least)
        if len(i):
            assert decontaminate.tile(item, doc, i, j, least) == brute_tiles(item, doc, least)


def test_leaks_equal_brute_force(spark):
    """Whole operator against the defining scan, with repeated words, several blocks and a long run of one word."""
    rng = np.random.default_rng(8)
    word = lambda n, k: " ".join(f"w{x}" for x in rng.integers(0, k, n))
    items = [(k, word(int(rng.integers(2, 20)), 4)) for k in range(12)] + [(50, "aa " * 9), (51, None), (52, "")]
    docs = [(k, word(60, 5) + " " + (items[k % 12][1] or "")) for k in range(20)] + [(30, "aa " * 4000), (31, "aa " * 2 + "b"), (32, None), (33, "aa " * 4000 + "c d e f"), (None, items[3][1])]
    code = {}
    coded = lambda t: np.array([code.setdefault(x, len(code)) for x in (t or "").split()])
    want = set()
    for d, t in docs:
        for k, x in items:
            item, doc = coded(x), coded(t)
            if len(item) and len(doc):
                least = min(5, len(item))
                covered = sum(n for _, _, n in brute_tiles(item, doc[:200] if d in (30, 33) else doc, least))
                if covered >= 0.5 * len(item):
                    want.add((d, k, len(item), covered))
    frame = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    for size in (8 << 20, 100):
        got = decontaminate.contaminated(*frame, block_bytes=size).collect()
        assert len(got) == len(want) and {(r.doc_id, r.item_id, r.n_item_words, r.n_covered) for r in got} == want


def test_reordered_and_edited_passages(spark):
    item = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty"
    w = item.split()
    docs = [(1, "x y z " + item + " tail"), (2, " ".join(w[10:]) + " middle " + " ".join(w[:10])), (3, " ".join(w[:8]) + " other words only"), (4, None), (5, ""), (6, item.upper().replace(" ", ", ")), (None, item)]
    got = decontaminate.contaminated(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame([(7, item), (8, None), (9, ""), (7, item)], "item_id bigint, text string")).collect()
    assert {(r.doc_id, r.item_id) for r in got} == {(1, 7), (2, 7), (6, 7), (None, 7)} and len(got) == 8
    assert {r.n_tiles for r in got if r.doc_id == 2} == {2}
    left = decontaminate.clean(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame([(7, item)], "item_id bigint, text string"))
    assert sorted(r.doc_id for r in left.collect()) == [3, 4, 5]


def test_leaks_in_given_tables(spark, sf, odd, empty):
    docs, items = table(spark, sf), table(spark, sf, "benchmark")
    got = {(r.doc_id, r.item_id) for r in decontaminate.contaminated(docs, items).collect()}
    whole = {(d.doc_id, b.item_id) for d in docs.collect() for b in items.collect() if b.text in d.text}
    assert whole <= got
    blocked = {(r.doc_id, r.item_id) for r in decontaminate.contaminated(docs, items, block_bytes=1000).collect()}
    assert blocked == got
    assert decontaminate.contaminated(odd, items).collect() == [] and decontaminate.contaminated(empty, items).collect() == []
    assert decontaminate.contaminated(docs, items.limit(0)).collect() == []


# --- fingerprints --------------------------------------------------------------------------------

def brute_edits(rows):
    order = sorted(rows, key=lambda r: -(2**63) if r[0] is None else r[0], reverse=True)
    out = {}
    for k, (d, t) in enumerate(order):
        t, n = t or "", order[(k + 1) % len(order)][1] or ""
        cut = len(t) // 3
        out[d] = (len(t), hashlib.sha256((t[:len(t) - cut] + n[:cut]).encode()).hexdigest())
    return out


def test_edits_match_brute_force(spark, sf):
    docs = table(spark, sf)
    got = fingerprint.edits(docs).collect()
    assert {r.doc_id: (r.n_chars, r.edited_sha256) for r in got} == brute_edits([(r.doc_id, r.text) for r in docs.collect()])
    assert np.mean([r.near_edited for r in got]) > 0.5 > 0.2 > np.mean([r.near_next for r in got])
    text = {r.doc_id: r.text for r in docs.collect()}
    prints = {}
    for r in got:
        assert prints.setdefault(r.fingerprint, text[r.doc_id]) == text[r.doc_id]


def test_counters_go_on_over_runs_of_pieces(spark):
    """Many equal pieces count as often as they occur, over the runs in which bits are summed."""
    for n in (1, fingerprint.RUN, fingerprint.RUN + 1, 1000):
        once, many = (fingerprint.with_lanes(spark.createDataFrame([(t,)], "t string"), "t", "f").first().f for t in ("a b c d\n", "a b c d\n" * n))
        lanes = slice(1 + fingerprint.WIDE, None)
        assert many[lanes] == [n * x for x in once[lanes]] and len(many) == fingerprint.LONGS


def test_ranges_are_constants_of_the_plan(spark):
    """Bounds of ranges grow with the input: were they not folded to literals, each row would parse them again."""
    docs = spark.range(4000).selectExpr("id doc_id", "concat('t', id) text")
    plan = fingerprint.with_next(docs, {"text": "n"})._jdf.queryExecution().optimizedPlan().toString()
    assert "split(" not in plan and "transform(" not in plan


def test_fingerprint_is_a_multiset_sum(spark):
    rows = spark.createDataFrame([("a b c\nd e f", "d e f\na b c", "a b c", "d e f")], "x string, y string, p string, q string")
    for c in "xypq":
        rows = fingerprint.with_lanes(rows, c, f"f{c}")
    r = rows.select(*(f"f{c}" for c in "xypq"), fingerprint.add(rows.fp, rows.fq).alias("s"), fingerprint.remove(rows.fx, rows.fq).alias("d"), fingerprint.likeness(rows.fx, rows.fp).alias("n")).first()
    assert r.fx == r.fy == r.s and r.d == r.fp and r.fp != r.fq and 0.4 < r.n <= 1


def brute_print(text, hashes):
    """Lanes in Python integers; hashes: xxhash64 of (0, element) and of (k, that)."""
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    parts = re.findall(r"[^\x20\x09-\x0D]+(?:[\x20\x09]+[^\x20\x09-\x0D]+){0,3}", text or "")
    wide = [sum(hashes(k, hashes(0, x)) % 2**60 for x in lines) % 2**60 for k in range(1, 5)]
    bits = [sum((hashes(0, x) % 2**64 >> s & 1) + ((hashes(0, x) % 2**64 >> s + 30 & 1) << 30) for x in parts) for s in range(30)]
    signs = [2 * ((b >> 30 * k) % 2**30) - len(parts) for k in (0, 1) for b in bits]
    return [len(lines), *wide, len(parts), *bits], signs


def test_lanes_and_likeness_equal_python_integers(spark):
    from pyspark.sql import functions as F

    texts = ["a b c\nd e f g h i\n\n \t\nlast", "d e f g h i\na b c", "", None, "one two three four five six seven " * 40, "x\r\ny", "ä ö\nü"]
    frame = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "k int, t string")
    seen = {}

    def hashes(k, x):
        if (k, x) not in seen:
            seen[k, x] = spark.range(1).select(F.xxhash64(F.lit(k), F.lit(x))).first()[0]
        return seen[k, x]

    rows = {r.k: r.f for r in fingerprint.with_lanes(frame, "t", "f").collect()}
    want = {k: brute_print(t, hashes) for k, t in enumerate(texts)}
    assert rows == {k: w[0] for k, w in want.items()}
    both = fingerprint.with_lanes(frame, "t", "f").selectExpr("k a", "f fa").crossJoin(fingerprint.with_lanes(frame, "t", "f").selectExpr("k b", "f fb"))
    for r in both.select("a", "b", fingerprint.likeness(F.col("fa"), F.col("fb")).alias("x")).collect():
        x, y = np.array(want[r.a][1], float), np.array(want[r.b][1], float)
        size = np.sqrt((x @ x) * (y @ y))
        near = 1.0 if want[r.a][0] == want[r.b][0] else min(1.0, max(0.0, x @ y / size)) if size else 0.0
        assert abs(r.x - near) < 1e-9


def test_permuted_pieces_of_a_paragraph_differ(spark):
    a, b = "one two three four five six seven eight", "five six seven eight one two three four"
    r = fingerprint.with_lanes(fingerprint.with_lanes(spark.createDataFrame([(a, b)], "a string, b string"), "a", "x"), "b", "y").first()
    assert r.x != r.y and r.x[5:] == r.y[5:]


def test_next_of_hot_and_null_ids(spark):
    """An id on a third of all rows is cut into parts; every row's neighbour is the one of the sorted list."""
    from pyspark.sql import functions as F

    rows = [(None if k % 3 == 0 else k, f"text {k}") for k in range(300)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {(r.doc_id, r.text): r.n for r in fingerprint.with_next(docs, {"text": "n"}, 20).collect()}
    hashes = {r.text: r.h for r in docs.select("text", F.xxhash64("text").alias("h")).collect()}
    order = sorted(rows, key=lambda r: (-(2**63) if r[0] is None else r[0], hashes[r[1]]), reverse=True)
    assert got == {r: order[(k + 1) % 300][1] for k, r in enumerate(order)}


def test_edits_odd_rows(spark, odd, empty):
    got = fingerprint.edits(odd).collect()
    assert len(got) == len(TEXTS) and all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got)
    assert {r.n_chars for r in got if r.doc_id in (3, 4)} == {0}
    assert fingerprint.edits(empty).collect() == []
    one = fingerprint.edits(spark.createDataFrame([(5, "abcdef")], "doc_id bigint, text string")).first()
    assert one.edited_sha256 == hashlib.sha256(b"abcdab").hexdigest() and one.near_next == 1.0


# --- sharding and mixing ---------------------------------------------------------------------------

def test_shards_are_even_and_proportional(spark, sf):
    docs = table(spark, sf)
    got = sharding.digest(docs, 7).toPandas().merge(docs.select("doc_id", "source").toPandas(), on="doc_id")
    sizes = got.groupby("shard").size()
    assert len(got) == docs.count() and sizes.max() - sizes.min() <= 1
    assert all(sorted(g) == list(range(len(g))) for _, g in got.groupby("shard").slot)
    for _, g in got.groupby("source"):
        each = g.groupby("shard").size().reindex(range(7), fill_value=0)
        assert each.max() - each.min() <= 2


def test_sharding_matches_sql(spark, sf, odd):
    docs = table(spark, sf)
    same_as_sql(sharding.digest(docs), sharding.ORACLE, documents=docs.toPandas())
    same_as_sql(sharding.digest(odd), sharding.ORACLE, documents=odd.select("doc_id", "text", "source").toPandas().astype({"doc_id": "Int64"}))
    twice = spark.createDataFrame([(5, f"text {k % 7}", "a") for k in range(60)], "doc_id bigint, text string, source string")
    one, two = ({(r.text, r.shard, r.slot) for r in sharding.assign(twice.repartition(n), 4).collect()} for n in (1, 7))
    assert one == two


def test_sharding_odd_rows(spark, odd, empty):
    out = sharding.assign(odd, 3)
    assert set(odd.columns) | {"shard", "slot"} == set(out.columns) and out.count() == len(TEXTS)
    d = sharding.digest(odd, 3).collect()
    assert {r.size for r in d if r.doc_id in (3, 4)} == {16} and sorted(r.shard for r in d).count(0) in (4, 5)
    assert sharding.digest(empty).collect() == []


def test_mixing_matches_sql(spark, sf, odd):
    docs = table(spark, sf)
    same_as_sql(mixing.plan(docs), mixing.ORACLE, documents=docs.toPandas())
    plain = odd.select("doc_id", "text", "lang", "source")
    same_as_sql(mixing.plan(odd), mixing.ORACLE, documents=plain.toPandas().astype({"doc_id": "Int64"}))


def test_mix_repeats_documents(spark, sf, empty):
    docs = table(spark, sf)
    plan = mixing.plan(docs).toPandas()
    assert (plan.taken <= 2 * plan["size"]).all()
    by = plan.groupby("source_size").agg({"taken": "sum", "target": "max"})
    assert (abs(by.taken - by.target) <= 1).all()
    out = mixing.mix(docs)
    assert out.columns == docs.columns and abs(out.count() - 1.5 * docs.count()) < 0.3 * docs.count()
    assert mixing.plan(empty).collect() == [] and mixing.mix(empty).collect() == []


@pytest.mark.parametrize("seed", range(5))
def test_water_filling_is_feasible_and_exact(spark, seed):
    rng = np.random.default_rng(seed)
    size = rng.integers(1, 1000, 9)
    rows = spark.createDataFrame([(f"s{k}", int(v)) for k, v in enumerate(size)], "source string, size bigint")
    got = {r.source: r.target for r in mixing.targets(rows).collect()}
    weight, cap = np.array([[3, 1, 2][k % 3] for k in range(9)]), 2.0 * size
    target, free = np.zeros(9), np.ones(9, bool)
    while True:
        target[free] = (1.5 * size.sum() - cap[~free].sum()) * weight[free] / weight[free].sum()
        over = free & (target > cap + 1e-9)
        if not over.any():
            break
        target[over], free[over] = cap[over], False
    assert np.allclose([got[f"s{k}"] for k in range(9)], target)


# --- PII ---------------------------------------------------------------------------------------------

PATTERN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(n - 9 if n > 9 else n for n in (int(c) * (1 + k % 2) for k, c in enumerate(reversed(d)))) % 10 == 0


def brute_spans(text):
    out = []
    for kind, p in PATTERN.items():
        for m in re.finditer(p, text):
            d = re.sub("[^0-9]", "", m.group())
            ok = kind == "email" or kind == "ip" and all(int(x) <= 255 for x in m.group().split(".")) or kind == "card" and 16 <= len(d) <= 19 and luhn(d) or kind == "phone" and 8 <= len(d) <= 15
            if ok:
                out.append((kind, *m.span()))
    return out


@pytest.mark.parametrize("text", [
    "a@b.c x@y.com@z.org a@b@c.de @q.com a@b. a@-.x..y.z", "1.2.3.4.5.6.7.8.9 256.1.1.1 01.002.3.0255 1.2.3", "4111 1111 1111 1111 4111-1111-1111-1111 4111111111111111 1",
    "+1 (743) 555-3824 +12 +1( +1234567 +12345678 +1 2 3 4 5 6 7 8 9 0 1 2 3 4 5 6 +", "é" * 50 + " mail: ü.a+b@x-y.co.uk, +49.30.1234567)", "9" * 5000 + " a@" * 500 + "1." * 3000, "x" * 20000,
])
def test_base_spans_equal_the_patterns(text):
    assert pii.base_spans(text) == brute_spans(text)


def test_field_marks_repeated_numbers():
    text = "call +1 743 555-3824 or +17435553824 now. Later 17435553824 again, and 555 is a number."
    base = pii.base_spans(text)
    more = pii.field_spans(text, base)
    assert ("phone", text.index(" 17435553824") + 1, text.index(" again")) in [m for m in more]
    assert all(text[a:b] != "555" for _, a, b in more)
    assert pii.field_spans("version 1.2.3 of 2024 has 17 parts", []) == []
    doubled = "pay 4465758382889437 4465758382889437 now"
    assert [k for k, *_ in pii.field_spans(doubled, pii.base_spans(doubled))] == ["card", "card"]


def exact_marginals(unary, edges, pair):
    """Marginals by enumeration of all labellings."""
    n, k = unary.shape
    total = np.zeros((n, k))
    for code in itertools.product(range(k), repeat=n):
        p = np.exp(sum(unary[i, y] for i, y in enumerate(code)) + sum(m[code[a], code[b]] for (a, b), m in zip(edges, pair)))
        total[np.arange(n), code] += p
    return total / total.sum(axis=1, keepdims=True)


def test_beliefs_are_exact_on_a_tree():
    rng = np.random.default_rng(1)
    unary, edges, pair = rng.normal(size=(5, 3)), np.array([[0, 1], [1, 2], [1, 3], [4, 3]]), rng.normal(size=(4, 3, 3))
    assert np.allclose(pii.beliefs(unary, edges, pair, 80), exact_marginals(unary, edges, pair), atol=1e-6)
    assert np.allclose(pii.beliefs(unary, edges[:0], pair[:0]), exact_marginals(unary, [], []))


@pytest.mark.parametrize("seed", range(12))
def test_beliefs_on_loops_are_near_the_enumeration(seed):
    """Triangles and squares of chain and skip edges: the label agrees wherever it is clear, beliefs are near."""
    rng = np.random.default_rng(seed)
    model = pii.weights()
    n = 6
    unary = rng.normal(size=(n, 5))
    edges = np.array([(0, 1, -1), (1, 2, -1), (3, 4, -1), (0, 3, 0), (1, 4, 1), (0, 5, 1), (3, 5, 0)])
    pair = 0.4 * model.edge_potentials(edges[:, 2])
    want, got = exact_marginals(unary, edges[:, :2], pair), pii.beliefs(unary, edges[:, :2], pair, 60)
    clear = want.max(axis=1) > 0.6
    assert (want.argmax(axis=1) == got.argmax(axis=1))[clear].all() and abs(want - got).max() < 0.2


def test_field_needs_no_base_span():
    found = lambda t: [(k, t[a:b]) for k, a, b in pii.field_spans(t, pii.base_spans(t))]
    assert found("743-555-3824") == [("phone", "743-555-3824")] and found("tel (743)555-3824") == [("phone", "(743)555-3824")]
    assert found("call 743-555-3824 or 743-555-3824") == [("phone", "743-555-3824")] * 2
    assert found("no 7435553824 here") == [] and found("7435553824, that is 743-555-3824")[0] == ("phone", "7435553824")
    over = "Des +1 (826) 555-4081 190.137.223.204 du"  # the greedy base pattern runs on into the address
    assert [k for k, *_ in pii.base_spans(over)] == ["ip"] and found(over) == [("phone", "+1 (826) 555-4081")]


def test_field_on_planted_documents():
    """Data that base patterns cannot see, planted beside ordinary numbers: caught, and clean documents are left alone."""
    rng = random.Random(99)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(2, 9)))
    words = lambda n: " ".join(word() for _ in range(n))
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    caught = planted = left = 0
    for _ in range(300):
        a, b, c = str(rng.randint(200, 999)), digits(3), digits(4)
        first = rng.choice([f"+1 ({a}) {b}-{c}", f"+1-{a}-{b}-{c}", f"+1{a}{b}{c}", f"{a}-{b}-{c}", f"({a}){b}-{c}"])
        again = rng.choice([f"1{a}{b}{c}", f"{a}{b}{c}", f"{a}-{b}-{c}"])
        text = f"{words(6)} {first}, {words(5)} {rng.randint(1900, 2030)} {words(4)} {again} {words(3)}"
        at = text.rindex(again)
        planted += 1
        spans = [*pii.base_spans(text), *pii.field_spans(text, pii.base_spans(text))]
        caught += ("phone", at, at + len(again)) in spans
        n = digits(rng.choice([5, 8, 9, 10, 12]))
        clean = f"{words(4)} order {n} {words(3)} 2024-0{rng.randint(1, 9)}-1{rng.randint(0, 9)} {words(2)} version {digits(1)}.{digits(1)}. {words(2)} {rng.randint(1900, 2030)}, {n} {words(2)} {digits(3)}-{digits(2)}-{digits(4)} {digits(16)}x"
        left += not pii.field_spans(clean, pii.base_spans(clean))
    assert caught >= 0.95 * planted and left == 300


def test_find_and_redact(spark, sf, odd, empty):
    docs = table(spark, sf)
    for r, t in zip(pii.find(docs).orderBy("doc_id").collect(), docs.orderBy("doc_id").collect()):
        want = brute_spans(t.text)
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in want).encode()).hexdigest()
        assert {f"{k}:{a}:{b}" for k, a, b in want} <= set(r.spans.split(","))
    assert pii.find(odd).count() == len(TEXTS) and pii.find(empty).collect() == []
    assert all("@mail" not in (r.text or "") for r in pii.redact(docs).collect())


# --- templates -----------------------------------------------------------------------------------------

def test_templates_match_sql(spark, sf):
    docs = table(spark, sf)
    same_as_sql(templates.digest(docs), templates.ORACLE, documents=docs.toPandas())


def test_templates_generalise_variable_fields(spark):
    rows = [(k, f"own text {chr(97 + k)} of this page alone\nPosted on Monday by {'abcdefgh'[k] * 3} in the news section, printed page {k}\nshort") for k in range(8)]
    got = templates.drop_templates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert all(r.n_lines == 3 and r.n_dropped == 1 and "printed" not in r.kept_text and "own text" in r.kept_text for r in got)


def test_templates_of_repeated_rows_match_sql(spark):
    """Rows that repeat id and text are one document: five rows of one line in three documents stay."""
    line = "one line that stands here again"
    rows = [(1, line), (1, line), (1, line), (2, line), (3, line), (None, "x y"), (None, "x y"), (4, "x y\nx y\nz"), (4, "x y"), (5, "x y"), (6, "x y\nown"), (7, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = templates.digest(docs)
    assert {r.n_dropped for r in got.collect() if r.doc_id in (1, 2, 3)} == {0} and {r.n_dropped for r in got.collect() if r.doc_id == 6} == {1}
    same_as_sql(got, templates.ORACLE, documents=docs.toPandas().astype({"doc_id": "Int64"}))


def test_templates_without_broadcast(spark, sf, monkeypatch):
    docs = table(spark, sf)
    want = sorted(templates.digest(docs).collect())
    monkeypatch.setattr(templates, "FEW", 0)
    assert sorted(templates.digest(docs).collect()) == want


def test_templates_odd_rows(spark, odd, empty):
    got = {(r.doc_id, r.n_lines, r.n_dropped) for r in templates.drop_templates(odd).collect()}
    assert (3, 0, 0) in got and (4, 1, 0) in got and templates.digest(empty).collect() == []


# --- language ----------------------------------------------------------------------------------------------

def test_language_held_out_accuracy(spark, sf, empty):
    docs = table(spark, sf)
    got = {r.doc_id: r for r in language.identify(docs).collect()}
    want = {r.doc_id: r.lang for r in docs.collect()}
    held = [d for d in want if got[d].held_out]
    assert held and np.mean([got[d].lang_pred == want[d] for d in held]) >= 0.97
    import zlib

    assert all(got[d].held_out == (zlib.crc32(str(d).encode()) % 5 == 0) for d in want)
    assert language.identify(empty).collect() == []


def test_language_odd_rows(spark, odd):
    got = {r.doc_id: r for r in language.identify(odd).collect()}
    assert all(got[d].lang_pred == "und" and got[d].score == 0 for d in (3, 4, 5, 7))
    assert got[None].held_out and all(0 <= r.score <= 1 for r in got.values())
    unlabelled = odd.selectExpr("doc_id", "text", "cast(null as string) lang")
    assert {r.lang_pred for r in language.identify(unlabelled).collect()} == {"und"}


def test_batched_product_equals_kernel_regression():
    """The collapsed matrix gives the regression's values, computed here from sets of n-grams and a kernel matrix."""
    import pyarrow as pa

    from ranked_align.llm import kernel as K

    texts = ["the cat sat on the mat", "le chat est sur la table", "the dog ran off", "la souris mange du fromage", "a bird in the hand", "un oiseau dans la main"]
    langs = ["en", "fr"] * 3
    grams = lambda t: {t[i:i + n] for n in range(1, 5) for i in range(len(t) - n + 1)}
    k = lambda a, b: len(grams(a) & grams(b)) / np.sqrt(len(grams(a)) * len(grams(b)))
    z = texts[0:4:2] + texts[1:4:2]  # the first two of each language
    kzz, kxz = np.array([[k(a, b) for b in z] for a in z]), np.array([[k(a, b) for b in z] for a in texts])
    value, vector = np.linalg.eigh(kzz)
    white = vector @ np.diag(value ** -0.5) @ vector.T
    phi = kxz @ white
    target = np.array([[2.0 * (x == "en"), 2.0 * (x == "fr")] for x in langs])
    w = np.linalg.solve(phi.T @ phi + 0.01 * 6 / 4 * np.eye(4), phi.T @ target)
    probe = [*texts, "the mat", "sur la main", ""]
    want = np.array([[k(a, b) if a else 0 for b in z] for a in probe]) @ white @ w - 1
    model = language.fit(texts, langs, landmarks=4)
    got = model.decide(*language.presence(*K.text_view(pa.array(probe))))
    assert np.allclose(got, want, atol=1e-4)


def test_language_of_many_and_of_long_only(spark):
    """No cap on languages, and one whose texts are all long is learned too."""
    rng = random.Random(3)
    words = {f"l{k:02}": ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(30)] for k in range(80)}
    rows = [(n, " ".join(rng.choice(v) for _ in range(4000 if lang == "l07" else 40)), lang) for n, (lang, v) in enumerate((x, v) for x, v in words.items() for _ in range(12))]
    got = language.identify(spark.createDataFrame(rows, "doc_id bigint, text string, lang string")).collect()
    want = {r[0]: r[2] for r in rows}
    held = [r for r in got if r.held_out]
    assert np.mean([r.lang_pred == want[r.doc_id] for r in held]) > 0.95
    assert {r.lang_pred for r in got} == set(words)
