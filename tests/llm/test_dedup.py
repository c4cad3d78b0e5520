import hashlib
import re

import numpy as np
import pyarrow as pa

from ranked_align.llm import kernel as K
from ranked_align.llm import nearsketch, pages, substring
from tests.llm.conftest import TEXTS

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def rows_of(spark, sf, table="documents"):
    return spark.read.parquet(f"{sf}/{table}.parquet")


def brute_windows(rows, width):
    seen, out = {}, []
    texts = sorted(((-(2**63) if d is None else d), t or "") for d, t in rows)
    starts = {}
    for d, t in texts:
        w = WORD.findall(t)
        for i in range(len(w) - width + 1):
            key = tuple(w[i:i + width])
            starts.setdefault(key, (d, i))
    for d, t in texts:
        w = WORD.findall(t)
        gone = [False] * len(w)
        for i in range(len(w) - width + 1):
            if starts[tuple(w[i:i + width])] != (d, i):
                gone[i:i + width] = [True] * width
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        out.append((d, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out), seen


def test_words_and_hashes():
    buf, off = K.text_view(pa.array(["a bc  d", None, "", "xyz", " \x0b "]))
    w = K.Words(buf, off)
    assert [w.text(k) for k in range(len(w))] == [b"a", b"bc", b"d", b"xyz"]
    assert w.count.tolist() == [3, 0, 0, 1, 0]
    a = K.Words(*K.text_view(pa.array(["ab ba ab"]))).hash()
    assert a[0] == a[2] and a[0] != a[1]
    h = np.arange(50, dtype=np.uint64)
    for width in (1, 2, 3, 7, 20):
        direct = [int(sum(int(h[i + k]) * pow(int(K._STEP), width - 1 - k, 2**64) for k in range(width)) % 2**64) for i in range(51 - width)]
        assert K.window_hash(h, width).tolist() == direct
    assert K.sliding(h[::-1].copy(), 5).tolist() == [45 - k for k in range(46)]


def test_substring_matches_brute_force(spark, sf):
    docs = rows_of(spark, sf)
    got = sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substring.remove_repeats(docs, 20).collect())
    assert got == brute_windows([(r.doc_id, r.text) for r in docs.collect()], 20)[0]


def test_substring_odd_rows(spark, odd, empty):
    got = substring.remove_repeats(odd, 20).collect()
    mine = sorted(((-(2**63) if r.doc_id is None else r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in got)
    assert mine == brute_windows([(r[0], r[1]) for r in TEXTS], 20)[0]
    for r in got:
        assert hashlib.sha256(r.kept_text.encode()).hexdigest() == r.kept_sha256
    assert substring.remove_repeats(empty).collect() == []


def test_factors_point_to_equal_earlier_windows(spark, sf):
    docs = rows_of(spark, sf)
    words = {r.doc_id: WORD.findall(r.text) for r in docs.collect()}
    found = substring.factors(docs).collect()
    assert found
    for f in found:
        assert (f.source_id, f.source_start) < (f._k, f.start)
        n = f.length + 19
        assert words[f._k][f.start:f.start + n] == words[f.source_id][f.source_start:f.source_start + n]


def test_greedy_parse_equals_its_definition():
    """At each place the longest match that starts earlier anywhere, then a jump to its end."""
    rng = np.random.default_rng(6)
    for trial in range(60):
        n = int(rng.integers(1, 60))
        sym, new = rng.integers(0, 1 + trial % 7, n), rng.random(n) < 0.15
        new[0] = True
        place = substring._places(rng.integers(0, 4, n)[np.cumsum(new) - 1], np.arange(n))
        stop = [next((j for j in range(i + 1, n) if new[j]), n) for i in range(n)]

        def match(i, q):
            size = 0
            while i + size < stop[i] and q + size < stop[q] and sym[i + size] == sym[q + size]:
                size += 1
            return size

        best = [max([match(i, q) for q in range(n) if place[q] < place[i]], default=0) for i in range(n)]
        starts, i = [], 0
        while i < n:
            if best[i]:
                starts.append(i)
            i += max(1, best[i])
        d, length, source = substring.greedy(sym, new, place)
        assert length.tolist() == best and d.tolist() == starts
        assert all(place[source[i]] < place[i] and match(i, source[i]) == best[i] for i in range(n) if best[i])


def shingles(text, k):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    return frozenset(tuple(w[i:i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


def brute_components(rows, k, percent):
    sets = {d: shingles(t, k) for d, t in rows}
    low = {d: d for d in sets}
    root = lambda x: x if low[x] == x else root(low[x])
    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = root(a), root(b)
                low[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), root(d)) for d in ids}


def test_near_duplicates_match_brute_force(spark, sf):
    docs = rows_of(spark, sf)
    for width in (4, 5):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in nearsketch.near_duplicates(docs, width).collect()}
        assert got == brute_components([(r.doc_id, r.text) for r in docs.collect()], width, 80)


def test_near_duplicates_odd_rows(spark, odd, empty):
    got = nearsketch.near_duplicates(odd, 4).collect()
    assert len(got) == len(TEXTS)
    by = {r.doc_id: r for r in got}
    assert by[1].kept and by[2].component_id == 1 and not by[2].kept
    assert by[3].n_shingles == by[4].n_shingles == by[5].n_shingles == 0 and by[3].kept and by[4].component_id == 4
    assert by[6].n_shingles == 1 and by[None].component_id is None and by[None].kept
    assert sum(r.doc_id == 1 for r in got) == 2
    assert nearsketch.near_duplicates(empty).collect() == []


def test_near_copy_group_with_a_chain(spark):
    base = [f"t{k}" for k in range(200)]
    texts = []
    for n in range(40):
        words = list(base)
        for k in range(n):
            words[(k * 5) % 200] = f"n{k}"  # each text differs from the next by one word, the ends by many
        texts.append((n, " ".join(words)))
    docs = spark.createDataFrame(texts, "doc_id bigint, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in nearsketch.near_duplicates(docs, 4).collect()}
    assert got == brute_components(texts, 4, 80)


def test_sketch_coordinates_estimate_jaccard():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 2**63, 400, dtype=np.uint64)
    b = np.concatenate([a[:300], rng.integers(0, 2**63, 100, dtype=np.uint64)])
    s = nearsketch.sketches(np.concatenate([np.sort(a), np.sort(b), np.sort(a[:1])]), np.array([0, 400, 800, 801]))
    assert (s != ~np.uint64(0)).all()  # every coordinate fills, even for one element
    assert abs((s[0] == s[1]).mean() - 300 / 500) < 0.15


def test_pages(spark, sf):
    got = {r.page_id: r for r in pages.main_text(rows_of(spark, sf, "pages")).collect()}
    for r in rows_of(spark, sf, "pages").collect():
        text = got[r.page_id].text
        assert text and got[r.page_id].n_chars == len(text) and "track(" not in text and "©" not in text
    page = "<nav><a>Menu</a></nav><div class='cookie-notice'>We use cookies</div><main><h1>T &amp; U</h1><p>One<br>two<p>three <b>four</b><aside>side</aside><section class=comments><article>me too</article></section></main><form>f</form>"
    assert pages.blocks_of(page) == (True, ["T & U", "One two", "three four"], [1, 1, 1])
    assert pages.blocks_of("<div class=ad>buy<article><p>real</article>") == (True, ["real"], [1])
    assert pages.blocks_of("<p>a < b <3</p><!-- x") == (False, ["a < b <3"], [0])
    assert pages.blocks_of("<article><p>a</article><p>x<article><p>b<p>c</article>") == (True, ["a", "b", "c"], [1, 2, 2])


def test_pages_host_runs(spark):
    same = "Share this story with friends on every network you like today okay"
    rows = [(k, f"http://h.example/{k}", f"<div>{same}</div><div>x{k} has own words of page {k}</div>") for k in range(5)]
    rows += [(10, None, None), (11, "::", ""), (12, "http://other.example/", f"<div>{same}</div>")]
    got = {r.page_id: r.text for r in pages.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert all(got[k] == f"x{k} has own words of page {k}" for k in range(5))
    assert got[10] == got[11] == "" and got[12] == same


def brute_pages(rows):
    """Runs of 8 tokens on two distinct streams of a host, by a dictionary of all runs."""
    seen = {}
    streams = [[b.split() for b in pages.blocks_of(h or "")[1]] for _, _, h in rows]
    hosts = [re.match("http://([^/]*)", u or "") and u.split("/")[2] for _, u, _ in rows]
    for host, blocks in zip(hosts, streams):
        flat = tuple(x for b in blocks for x in b)
        for i in range(len(flat) - 7):
            seen.setdefault((host, flat[i:i + 8]), set()).add(flat)
    out = {}
    for (page_id, _, html), host, blocks in zip(rows, hosts, streams):
        flat = tuple(x for b in blocks for x in b)
        gone = [False] * len(flat)
        for i in range(len(flat) - 7):
            if len(seen[host, flat[i:i + 8]]) > 1:
                gone[i:i + 8] = [True] * 8
        at, text = 0, []
        for b in blocks:
            kept = " ".join(x for x, g in zip(b, gone[at:]) if not g)
            at += len(b)
            text += [kept] if kept else []
        out[page_id] = "\n\n".join(text)
    return out


def test_page_runs_equal_brute_force_for_any_grouping(spark):
    """A host of 200 pages with runs on two pages each, copies, and the same runs on another host; 1 to 300 groups."""
    rng = np.random.default_rng(4)
    words = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 5000, n))
    twice = [words(12) for _ in range(40)]
    rows = [(k, f"http://big.example/{k}", f"<p>{words(15)}<p>{twice[k % 40] if k < 80 else words(9)}<p>{words(3)}<p>{words(20)}") for k in range(200)]
    rows += [(300 + k, "http://small.example/", f"<p>{twice[k]}<p>{words(8)}") for k in range(5)]
    rows += [(400 + k, f"http://big.example/c{k}", rows[90][2]) for k in range(6)]  # copies are one page
    want = brute_pages(rows)
    assert sum(want[k].count("\n\n") == 2 for k in range(80)) == 80
    frame = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    for groups in (1, 7, 300):
        assert {r.page_id: r.text for r in pages.main_text(frame, groups).collect()} == want


def test_page_runs_inside_articles(spark):
    """What every page of a host says goes from articles too, what some say stays; articles that are copied whole beside a unique one are teasers."""
    rng = np.random.default_rng(9)
    words = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 9000, n))
    share, quote, teaser = "Tell your friends about us and come back tomorrow morning", words(14), words(20)
    rows, want = [], {}
    for k in range(40):
        own = words(30)
        some = f"<p>{quote}</p>" if k % 2 else ""
        rows.append((k, "https://h.example/x", f"<article><h1>Title {k}</h1><p>{own}</p>{some}<p>{share}</p></article><article><p>{teaser}</p></article>"))
        want[k] = "\n\n".join([f"Title {k}", own] + [quote] * (k % 2))
    frame = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    for groups in (1, 9):
        assert {r.page_id: r.text for r in pages.main_text(frame, groups).collect()} == want
    few = {r.page_id: r.text for r in pages.main_text(frame.limit(5)).collect()}
    assert all(share in t for t in few.values())


def test_suffix_ranks_by_prefix_doubling():
    token = np.array([3, 1, 2, 1, 2, 3, 1, 2, 1, 2])
    page = np.array([0] * 5 + [1] * 5)
    rank = pages.suffix_ranks(token, page, 4)
    key = [tuple(t for t, p in zip(token[i:i + 4], page[i:i + 4]) if p == page[i]) for i in range(10)]
    assert [sorted(set(key)).index(k) for k in key] == [sorted(set(rank)).index(r) for r in rank]


def test_registered_sql(spark, sf):
    from tests.llm.test_text_ops import same_as_sql

    docs = rows_of(spark, sf)
    same_as_sql(substring.remove_repeats(docs, 20, with_text=False), substring.ORACLE, documents=docs.toPandas())
    same_as_sql(nearsketch.near_duplicates(docs, 4), nearsketch.ORACLE, documents=docs.toPandas())


def test_near_duplicates_of_repeated_ids(spark):
    """Rows that repeat an id with different texts are one document with two texts; neither text's links are lost."""
    a, b = ([f"{c}{k}" for k in range(60)] for c in "ab")
    near = lambda words: [*words[:-1], "z"]
    rows = [(7, a), (7, b), (9, near(a)), (10, near(b)), (3, near(near(b)[:-2] + ["y", "z"])), (12, [f"c{k}" for k in range(60)])]
    for parts in (1, 8):
        docs = spark.createDataFrame([(d, " ".join(w)) for d, w in rows], "doc_id bigint, text string").repartition(parts)
        got = {(r.doc_id, r.component_id) for r in nearsketch.near_duplicates(docs, 4).collect()}
        assert got == {(7, 3), (9, 3), (10, 3), (3, 3), (12, 12)}


def test_blocks_compare_every_pair_of_an_open_bucket(spark):
    """Star and neighbours off: what they leave open is found block by block, for any number of partitions and blocks."""
    rng = np.random.default_rng(5)
    texts = []
    for n in range(160):
        words = [f"t{k}" for k in range(120)]
        for k in rng.choice(120, int(rng.integers(2, 9)), replace=False):
            words[k] = f"n{n}_{k}" if n % 3 else f"m{n // 6}_{k}"
        texts.append((n, " ".join(words)))
    want = brute_components(texts, 3, 80)
    assert 1 < len({c for _, c in want.values()}) < 160
    docs = spark.createDataFrame(texts, "doc_id bigint, text string")
    for parts, block in ((1, 512), (8, 16), (64, 5)):
        found = nearsketch.near_duplicates(docs.repartition(parts), 3, neighbours=0, block=block)
        assert {r.doc_id: (r.n_shingles, r.component_id) for r in found.collect()} == want


def test_agreements_and_links_equal_brute_force():
    rng = np.random.default_rng(2)
    x, y = rng.integers(0, 3, (5, 128), dtype=np.uint8), rng.integers(0, 3, (7, 128), dtype=np.uint8)
    assert (nearsketch.agreements(x, y) == (x[:, None] == y[None]).sum(axis=2)).all()
    sets = [np.unique(rng.integers(0, 60, rng.integers(20, 60))) for _ in range(40)]
    i, j = np.array([(i, j) for i in range(40) for j in range(i)]).T
    want = [2 * len(np.intersect1d(sets[a], sets[b])) >= len(np.union1d(sets[a], sets[b])) for a, b in zip(i, j)]
    assert nearsketch._meets(50, i, j, sets, 60).tolist() == want


def test_components_equal_union_find(spark):
    rng = np.random.default_rng(3)
    for n, m in ((30, 20), (60, 60), (40, 0)):
        edges = {(int(max(a, b)), int(min(a, b))) for a, b in rng.integers(0, n, (m, 2)) if a != b}
        low = list(range(n))

        def root(x):
            while low[x] != x:
                x = low[x]
            return x

        for a, b in edges:
            x, y = root(a), root(b)
            low[max(x, y)] = min(x, y)
        got = {r.id: r.low for r in nearsketch.components(spark.createDataFrame(list(edges), "x bigint, y bigint")).collect()}
        assert got == {k: root(k) for k in range(n) if root(k) != k}
    chain = spark.range(1, 40).selectExpr("id x", "id - 1 y")
    assert {r.low for r in nearsketch.components(chain).collect()} == {0}


def test_near_copies_inside_a_large_template_family(spark):
    """3,000 classes at 0.75 from each other hide 30 pairs at 88 / 108: each pair is found, and nothing else."""
    n, pairs = 3000, 30
    twin = {n - 1 - k: k for k in range(pairs)}
    own = lambda i: [f"p{twin.get(i, i)}_{k}" for k in range(4)] + [f"q{i}_{k}" for k in range(10)]
    docs = spark.createDataFrame([(i, " ".join([f"t{k}" for k in range(84)] + own(i))) for i in range(n)], "doc_id bigint, text string")
    got = {r.doc_id: r.component_id for r in nearsketch.near_duplicates(docs.repartition(8), 1).collect()}
    assert got == {i: twin.get(i, i) for i in range(n)}
