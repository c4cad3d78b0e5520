import math
import random

import numpy as np
import pytest
from hypothesis import example, given, settings
from hypothesis import strategies as st

from ranked_align import bounds, kernel, scoring, stats
from ranked_align.alphabet import EVENTS, LETTERS, NUCLEOTIDES, Alphabet
from ranked_align.index.tree import ShardIndex
from ranked_align.operators import metrics, word_seed
from ranked_align.scoring import Affine, Linear
from ranked_align.search import by_evalue, engine, router
from ranked_align.search.engine import Counters, Query

U = scoring.unit(NUCLEOTIDES)
TARGET, QUERY = NUCLEOTIDES.codes("AGTACGCCTAG"), NUCLEOTIDES.codes("TACG")


def blocks(seqs):
    codes = np.concatenate([np.append(s, 0) for s in seqs]).astype(np.uint8)
    size = np.array([len(s) + 1 for s in seqs])
    return codes, np.cumsum(size) - size


def exact(seqs, queries, scheme):
    codes, starts = blocks(seqs)
    return {(q.query_id, k, int(v)) for q in queries for k, v in enumerate(kernel.full_scores(codes, starts, q.codes, scheme)) if v >= q.min_score}


def found(index, queries, scheme, *args):
    return set(map(tuple, np.array(engine.hits(index, queries, scheme, *args)).T.tolist()))


# --- worked example: values recomputed by hand from the recurrence ------------------------------------

def test_full_matrix():
    assert kernel.matrix(QUERY, TARGET, U).tolist() == [
        [0, 0, 1, 0, 0, 0, 0, 0, 1, 0, 0], [1, 0, 0, 2, 1, 0, 0, 0, 0, 2, 1], [0, 0, 0, 1, 3, 2, 1, 1, 0, 1, 1], [0, 1, 0, 0, 2, 4, 3, 2, 1, 0, 2],
    ]


def test_rest_gain_and_seed():
    assert bounds.rest_gain(QUERY, U).tolist() == [4, 3, 2, 1, 0]
    assert (bounds.seed(QUERY, U, 1) == 0).tolist() == [True] * 4 + [False]
    assert bounds.seed(QUERY, U, 5) is None and bounds.depth(QUERY, U, 1) == 7
    assert bounds.depth(np.ones(16, int), U, 10) == 22


def test_tree_shape_and_exact_find():
    index = ShardIndex.build([TARGET], [0])
    nodes = index.nodes()
    assert sum(n["is_leaf"] for n in nodes) == 11 and sum(not n["is_leaf"] for n in nodes) == 6
    inner = sorted(NUCLEOTIDES.text(TARGET[n["position"]:n["position"] + n["depth"]]) for n in nodes if not n["is_leaf"])
    assert inner == ["", "A", "AG", "C", "G", "TA"]
    lo, hi = index.find(QUERY)
    assert index.pos[lo:hi].tolist() == [2]
    assert index.find(NUCLEOTIDES.codes("TT")) == (0, 0)


def test_example_search():
    index = ShardIndex.build([TARGET], [7])
    assert list(engine.ranked(index, Query(0, QUERY, 1), U)) == [(7, 4)]
    c = Counters()
    engine.hits(index, [Query(0, QUERY, 1)], U, "level", kernel.PruneRules(), c)
    assert c.columns[0] < 4 * 11


def test_traceback():
    assert kernel.traceback(QUERY, TARGET, U) == (4, 0, 4, 2, 6, "====")
    d = scoring.unit(NUCLEOTIDES, 2, -1, -2)
    score, *_, ops = kernel.traceback(NUCLEOTIDES.codes("ACGTACGT"), NUCLEOTIDES.codes("ACGTTACGT"), d)
    assert score == 14 and ops.count("d") == 1 and ops.count("=") == 8


# --- search equals the whole matrix, whatever the schedule, shard form and gap model ----------------------

@settings(max_examples=120, deadline=None)
@example(3715)  # a query symbol that can match nothing is skipped for free
@given(st.integers(0, 10**9))
def test_search_is_exact(seed):
    rng = random.Random(seed)
    alphabet = Alphabet("abcd"[:rng.randint(1, 4)], rng.choice(["drop", "map"]))
    text = lambda n: alphabet.codes("".join(rng.choice(alphabet.symbols + ("?" if alphabet.mode == "map" else "")) for _ in range(n)))
    seqs = [text(rng.randint(1, 30)) for _ in range(rng.randint(1, 8))]
    seqs += [seqs[0]] * rng.randint(0, 2)
    scheme = scoring.unit(alphabet, rng.randint(1, 4), -rng.randint(1, 3), -rng.randint(1, 3))
    if rng.random() < 0.3:
        n = alphabet.size
        scheme = scoring.from_matrix(alphabet, np.array([[rng.randint(-3, 4) for _ in range(n)] for _ in range(n)]), [-rng.randint(1, 4) for _ in range(n)], [-rng.randint(1, 4) for _ in range(n)])
    if rng.random() < 0.4:
        e = rng.randint(1, 2)
        scheme = scheme.with_gap(Affine(e + rng.randint(0, 3), e))
    queries = [Query(k, text(rng.randint(1, 12)), rng.randint(1, 9)) for k in range(4)]
    depth = max(bounds.depth(q.codes, scheme, q.min_score) for q in queries) + 1
    want = exact(seqs, queries, scheme)
    for q in queries:
        assert [kernel.traceback(q.codes, s, scheme)[0] for s in seqs] == kernel.full_scores(*blocks(seqs), q.codes, scheme).tolist()
    whole = ShardIndex.build(seqs, range(len(seqs)), max(depth, 4))
    window = [(k, p) for k, s in enumerate(seqs) for p in range(len(s))]
    lexical = ShardIndex.from_windows([bytes(seqs[k][p:p + depth]) for k, p in window], [k for k, _ in window], [p for _, p in window], depth)
    packed = ShardIndex.unpack(whole.pack())
    work = set()
    for index in (whole, lexical, packed):
        for schedule in ("level", "best", "depth"):
            c = Counters()
            assert found(index, queries, scheme, schedule, kernel.PruneRules(), c) == want
            work.add(tuple(sorted(c.columns.items())))
    assert len(work) == 1  # the columns filled do not depend on order or shard form
    for rules in (kernel.PruneRules(no_gain=False), kernel.PruneRules(nonpositive=False), kernel.PruneRules(threshold=False)) if scheme.affine is None else ():
        assert found(whole, queries, scheme, "level", rules) == want
    for q in queries:
        full = sorted(((k, v) for i, k, v in want if i == q.query_id), key=lambda x: (-x[1], x[0]))
        assert list(engine.ranked(whole, q, scheme)) == full
        top = list(engine.ranked(whole, q, scheme, 2))
        assert top == [x for x in full if len(full) <= 2 or x[1] >= full[1][1]]


def test_no_pruning_gives_the_same_answers():
    rng = random.Random(3)
    seqs = [LETTERS.codes("".join(rng.choice("ab") for _ in range(12))) for _ in range(5)]
    s = scoring.unit(LETTERS)
    queries = [Query(0, LETTERS.codes("abba"), 2)]
    index = ShardIndex.build(seqs, range(5))
    assert found(index, queries, s, "level", kernel.PruneRules.none()) == exact(seqs, queries, s)


@pytest.mark.parametrize("gap", [Linear(1), Affine(3, 1)])
def test_batches_of_any_size_do_the_same_work(monkeypatch, gap):
    rng = np.random.default_rng(11)
    seqs = [rng.integers(1, 5, size=int(n)) for n in rng.integers(5, 60, size=25)]
    queries = [Query(k, rng.integers(1, 5, size=m), 3) for k, m in enumerate((4, 6, 9, 13, 20))]
    scheme, index = U.with_gap(gap), ShardIndex.build(seqs, range(len(seqs)))
    work = set()
    for batch in (1, 7, 50, engine.BATCH):
        monkeypatch.setattr(engine, "BATCH", batch)
        c = Counters()
        assert found(index, queries, scheme, "level", kernel.PruneRules(), c) == exact(seqs, queries, scheme) != set()
        work.add((tuple(sorted(c.columns.items())), tuple(sorted(c.live.items()))))
    assert len(work) == 1


def test_higher_threshold_is_a_subset_and_never_more_work():
    rng = random.Random(5)
    seqs = [EVENTS.codes("".join(rng.choice("cepsv") for _ in range(80))) for _ in range(40)]
    s, q = scoring.unit(EVENTS, 2, -1, -2), EVENTS.codes("vcpvecps")
    index, before, work = ShardIndex.build(seqs, range(40)), None, None
    for floor in range(16, 3, -2):
        c = Counters()
        now = found(index, [Query(0, q, floor)], s, "level", kernel.PruneRules(), c)
        assert before is None or before <= now
        assert work is None or work <= c.columns.get(0, 0)
        before, work = now, c.columns.get(0, 0)


def test_edge_cases():
    s = scoring.unit(Alphabet("abcd"))
    a = s.alphabet.codes
    index = ShardIndex.build([a("ab"), a("cd")], [1, 2])
    assert found(index, [Query(0, a("bc"), 1)], s) == {(0, 1, 1), (0, 2, 1)}  # never across two sequences
    assert found(ShardIndex.build([a("abc")] * 3, [1, 2, 3]), [Query(0, a("abc"), 3)], s) == {(0, k, 3) for k in (1, 2, 3)}
    assert found(ShardIndex.build([a("abc"), a("abcd")], [1, 2]), [Query(0, a("bcd"), 2)], s) == {(0, 1, 2), (0, 2, 3)}
    assert found(ShardIndex.build([a("a" * 200)], [1]), [Query(0, a("aaaa"), 4)], s) == {(0, 1, 4)}
    assert found(ShardIndex.build([a("abcda")], [1]), [Query(0, a("abcdabcdabcdabcdabcd"), 5)], s) == {(0, 1, 5)}
    assert found(index, [Query(0, a("ab"), 3)], s) == set()
    assert len(ShardIndex.build([], [])) == 0 and found(ShardIndex.build([], []), [Query(0, a("ab"), 1)], s) == set()
    with pytest.raises(ValueError):
        found(index, [Query(0, a("ab"), 0)], s)
    with pytest.raises(ValueError):
        bounds.rest_gain(a(""), s)
    with pytest.raises(ValueError):
        scoring.unit(Alphabet("ab"), skip=1)
    with pytest.raises(ValueError):
        found(ShardIndex.build([a("abcd")], [1], 3), [Query(0, a("abcd"), 1)], s)


def test_affine_with_equal_costs_is_linear():
    rng = random.Random(9)
    seqs = [LETTERS.codes("".join(rng.choice("abc") for _ in range(25))) for _ in range(10)]
    q = [Query(0, LETTERS.codes("abcabcab"), 3)]
    base = scoring.unit(LETTERS, 2, -1, -2)
    assert exact(seqs, q, base.with_gap(Linear(2))) == exact(seqs, q, base.with_gap(Affine(2, 2)))


def test_long_scores_use_wide_integers():
    s = scoring.from_matrix(LETTERS, np.where(np.eye(26, dtype=bool), 900, -700), -500, -500)
    seqs, q = [LETTERS.codes("abcdefghij" * 2), LETTERS.codes("abcxdefghij")], [Query(0, LETTERS.codes("abcdefghij"), 5000)]
    assert found(ShardIndex.build(seqs, [0, 1]), q, s) == exact(seqs, q, s) != set()


# --- statistics -----------------------------------------------------------------------------------------------

def test_lambda_and_thresholds():
    m = stats.fit({c: 1 for c in "ACGT"}, U)
    assert abs(m.lam - math.log(3)) < 1e-9 and abs(stats.unit_lambda(0.25) - math.log(3)) < 1e-12
    model = stats.ChanceModel(math.log(4), 0.1)
    s = model.min_score(10, 16, 1_000_000)
    assert model.e_value(s, 16, 1_000_000) <= 10 < model.e_value(s - 1, 16, 1_000_000)
    with pytest.raises(ValueError):
        stats.fit({"A": 1.0}, U)
    assert 0.01 < stats.estimate_k(U, {c: 1 for c in "ACGT"}, m, 100, 60) < 2


def test_length_adjusted_order():
    s = scoring.unit(Alphabet("abcd"), 2, -1, -2)
    a = s.alphabet.codes
    rng = random.Random(2)
    seqs = [a("".join(rng.choice("abcd") for _ in range(n))) for n in (8, 20, 60, 200, 15, 90)]
    model, q = stats.ChanceModel(0.5, 0.1, 1.0), Query(0, a("abcdab"), 4)
    got = list(by_evalue.ranked(ShardIndex.build(seqs, range(6)), q, s, model, 400))
    want = {k: v for _, k, v in exact(seqs, [q], s)}
    assert {k: v for k, v, _ in got} == want and [e for *_, e in got] == sorted(e for *_, e in got)
    assert all(abs(e - model.target_e(v, 6, 400, len(seqs[k]))) < 1e-9 for k, v, e in got)


# --- heuristic, router, pool ---------------------------------------------------------------------------------------

@pytest.mark.parametrize("options", [{}, {"drop": 3}, {"similar": 3}, {"two_hit": 8}, {"gapped": True}])
def test_heuristic_never_beats_exact(options):
    rng = random.Random(4)
    alphabet = Alphabet("abcd")
    s = scoring.unit(alphabet, 2, -1, -2)
    seqs = [alphabet.codes("".join(rng.choice("abcd") for _ in range(40))) for _ in range(60)]
    for n in range(5):
        q = Query(0, alphabet.codes("".join(rng.choice("abcd") for _ in range(10))), 9)
        row, score = word_seed.block_hits(*blocks(seqs), q, s, 3, **options)
        best = {k: v for _, k, v in exact(seqs, [q], s)}
        assert all(k in best and v <= best[k] for k, v in zip(row.tolist(), score.tolist()))
        plain = set(word_seed.block_hits(*blocks(seqs), q, s, 3)[0].tolist())
        if "similar" in options:
            assert plain <= set(row.tolist())
        if "two_hit" in options:
            assert set(row.tolist()) <= plain


def test_router_keeps_every_prefix_that_matters():
    rng = random.Random(6)
    alphabet = Alphabet("abc")
    s = scoring.unit(alphabet)
    seqs = [alphabet.codes("".join(rng.choice("abc") for _ in range(20))) for _ in range(10)]
    q = Query(0, alphabet.codes("abcabc"), 5)
    prefixes = sorted({alphabet.text(x[k:k + 3]) for x in seqs for k in range(len(x))})
    live = router.live_prefixes(prefixes, q, s)
    assert set(live) < set(prefixes)
    for x in seqs:
        score, _, _, a, _, _ = kernel.traceback(q.codes, x, s)
        if score >= 5:
            assert alphabet.text(x[a:a + 3]) in live


def test_clock_pool():
    log = [("inner", 0), ("symbols", 1), ("inner", 0), ("leaves", 2), ("symbols", 1), ("inner", 0)]
    assert metrics.simulate_clock(iter(log), 10) == {"inner": [3, 2], "symbols": [2, 1], "leaves": [1, 0]}
    small = metrics.simulate_clock(iter(log), 1)
    assert sum(h for _, h in small.values()) == 0


def test_alphabet():
    a = Alphabet("ab", "map")
    assert a.codes("abc").tolist() == [1, 2, 3] and Alphabet("ab").codes("acb").tolist() == [1, 2]
    for bad in ("", "aa", "é"):
        with pytest.raises(ValueError):
            Alphabet(bad)


@pytest.mark.parametrize("part", [8, 64, 1 << 16])
def test_blocks_of_queries_score_as_single_ones(part, monkeypatch):
    """Queries that share a block's layout, in parts of any size, get the scores of the plain matrix; one with skip scores of its own for target symbols too."""
    from ranked_align import alphabet, kernel, scoring

    monkeypatch.setattr(kernel, "PART", part)
    rng, letters = np.random.default_rng(3), alphabet.LETTERS
    n = letters.size
    schemes = [scoring.unit(letters), scoring.unit(letters, 5, -1, -1), scoring.from_matrix(letters, np.where(np.eye(n, dtype=bool), 3, -2), [-1 - i % 3 for i in range(n)], -2), scoring.from_matrix(letters, rng.integers(-5, 9, (n, n)), -2, [-1 - i % 3 for i in range(n)])]
    for symbols in (2, 26):
        texts = [rng.integers(1, symbols + 1, rng.integers(1, 60)).astype(np.uint8) for _ in range(25)]
        queries = [rng.integers(1, symbols + 1, rng.integers(1, 25)).astype(np.uint8) for _ in range(6)]
        codes = np.concatenate([x for t in texts for x in (t, np.zeros(1, np.uint8))])
        starts = np.cumsum([0, *(len(t) + 1 for t in texts[:-1])])
        for s in schemes:
            got = list(kernel.block_scores(codes, starts, queries, s))
            assert all((g == kernel.full_scores(codes, starts, q, s)).all() for g, q in zip(got, queries))
            assert [int(g[0]) for g in got] == [int(kernel.matrix(q, texts[0], s).max()) for q in queries]


def test_a_block_is_filled_together_for_all_queries():
    """Scores in bytes and in 16 bits, pieces of long sequences and uneven lanes give the plain matrix, in a fraction of the time of single queries."""
    import time

    from ranked_align import alphabet, kernel

    rng, letters = np.random.default_rng(8), alphabet.LETTERS
    queries = [rng.integers(1, 27, m).astype(np.uint8) for m in (6, 7, 8, 10, 12, 16, 20, 30, 40, 56)]
    base = rng.integers(1, 27, 9000).astype(np.uint8)
    base[2000:2056] = base[4090:4146] = base[8944:] = queries[-1]
    for s in (scoring.unit(letters), scoring.unit(letters, 3, -2, -3), scoring.unit(letters, 900, -2, -300)):
        codes, starts = blocks([base, base[:400], base[:0], base[1990:2057], base[8000:]])
        got = list(kernel.block_scores(codes, starts, queries, s))
        assert all((g == kernel.full_scores(codes, starts, q, s)).all() for g, q in zip(got, queries))
    many = [rng.integers(1, 27, 400).astype(np.uint8) for _ in range(600)]
    codes, starts = blocks(many)
    s, spent = scoring.unit(letters), []
    for run in (lambda: list(kernel.block_scores(codes, starts, 3 * queries, s)), lambda: [kernel.full_scores(codes, starts, q, s) for q in 3 * queries]):
        run()
        began = time.process_time()
        run()
        spent.append(time.process_time() - began)
    assert spent[0] < spent[1] / 8


def test_one_search_gives_the_answers_and_columns_of_all_higher_thresholds():
    rng = np.random.default_rng(12)
    base = [rng.integers(1, 5, 50).astype(np.uint8) for _ in range(8)]
    seqs = base + [np.append(x[rng.integers(0, 9):], x[:20]) for x in base]
    ix = ShardIndex.build(seqs, range(len(seqs)), 128)
    for s in (scoring.unit(NUCLEOTIDES), scoring.unit(NUCLEOTIDES, 2, -1, -2)):
        codes = [rng.integers(1, 5, m).astype(np.uint8) for m in (5, 9, 14)] + [base[0][3:20]]
        top = [int(s.pair[1, 1]) * len(q) for q in codes]
        c = Counters(by_bound={})
        low = engine.hits(ix, [Query(k, q, 3) for k, q in enumerate(codes)], s, counters=c)
        for k, q in enumerate(codes):
            for floor in range(3, top[k] + 3):
                own = Counters()
                found = engine.hits(ix, [Query(k, q, floor)], s, counters=own)
                keep = (low[0] == k) & (low[2] >= floor)
                assert found[1].tolist() == low[1][keep].tolist() and found[2].tolist() == low[2][keep].tolist()
                assert sum(n for (i, bound), n in c.by_bound.items() if i == k and bound >= floor) == own.columns.get(k, 0)


def test_suffixes_of_repeated_text_are_ordered_by_groups():
    """Equal to plain sorting; a large shard takes a small multiple of one sort of its symbols."""
    import time

    rng = np.random.default_rng(6)
    for depth in (3, 20, 128):
        base = rng.integers(1, 27, 150).astype(np.uint8)
        texts = [base, base[40:], rng.integers(1, 3, 60).astype(np.uint8), np.full(200, 3, np.uint8), base[:0], np.append(base, base)]
        ix = ShardIndex.build(texts, range(len(texts)), depth)
        whole = [(r, p) for r, t in enumerate(texts) for p in range(len(t))]
        cut = lambda x: texts[x[0]][x[1]:].tobytes()[:ix.depth]  # noqa: E731, B023
        place = list(zip(ix.seq.tolist(), ix.pos.tolist()))
        assert sorted(place) == whole and [cut(x) for x in place] == sorted(cut(x) for x in whole)
        for k in range(1, len(place)):
            a, b = (texts[r][p:].tobytes() for r, p in (place[k - 1], place[k]))
            same = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
            assert min(int(ix.lcp[k]), depth) == min(same if a != b else depth, depth)
    texts = [rng.integers(1, 27, 400).astype(np.uint8) for _ in range(2500)]
    began = time.process_time()
    np.unique(np.concatenate(texts).astype(np.int64) * rng.integers(1, 1 << 40, 1_000_000), return_inverse=True)
    one, began = time.process_time() - began, time.process_time()
    ShardIndex.build(texts, range(len(texts)), 128)
    assert time.process_time() - began < 8 * one


def test_words_of_a_block_are_shared_by_queries():
    rng = np.random.default_rng(5)
    seqs = [rng.integers(1, 5, rng.integers(1, 40)).astype(np.uint8) for _ in range(20)]
    s = scoring.unit(NUCLEOTIDES)
    codes, starts = blocks(seqs)
    words = word_seed.block_words(codes, 3, s)
    assert len(words[0]) == sum(max(0, len(t) - 2) for t in seqs) and (np.diff(words[0]) >= 0).all()
    for k in range(5):
        q = Query(k, rng.integers(1, 5, 8).astype(np.uint8), 4)
        one, own = word_seed.block_hits(codes, starts, q, s, 3, words=words), word_seed.block_hits(codes, starts, q, s, 3)
        assert one[0].tolist() == own[0].tolist() and one[1].tolist() == own[1].tolist()
        assert all(any((t[a:a + 3] == q.codes[b:b + 3]).all() for a in range(len(t) - 2) for b in range(6)) for t in (seqs[r] for r in one[0]))


@pytest.mark.parametrize("together, band, batch", [(128, 4, 1 << 15), (3, 1, 1 << 15), (3, 100, 5)])
def test_best_answers_of_queries_together_are_those_of_each(together, band, batch, monkeypatch):
    """Queries of several lengths in one best-first search, in any groups: each query's k best with ties, in its own order."""
    monkeypatch.setattr(engine, "RANKED", together)
    monkeypatch.setattr(engine, "BAND", band)
    monkeypatch.setattr(engine, "BATCH", batch)
    rng = np.random.default_rng(7)
    alphabet = Alphabet("abcd")
    seqs = [rng.integers(1, 5, rng.integers(1, 60)).astype(np.uint8) for _ in range(40)]
    s = scoring.unit(alphabet, 2, -1, -2)
    index = ShardIndex.build(seqs, np.arange(40) * 3, 128)
    queries = [Query(50 - k, rng.integers(1, 5, rng.integers(2, 15)).astype(np.uint8), 3) for k in range(8)]
    queries.append(Query(99, queries[0].codes, 1000))  # out of reach
    want = {k: sorted(((int(index.seq_ids[i]), kernel.traceback(q.codes, t, s)[0]) for i, t in enumerate(seqs)), key=lambda x: (-x[1], x[0])) for k, q in enumerate(queries)}
    for top_k in (None, 1, 5, 1000):
        got = {k: [] for k in range(len(queries))}
        for place, seq, score in engine.ranked_all(index, queries, s, top_k):
            for k, i, v in zip(place.tolist(), seq.tolist(), score.tolist()):
                got[k].append((i, v))
        for k, q in enumerate(queries):
            able = [x for x in want[k] if x[1] >= q.min_score]
            last = able[min(top_k or len(able), len(able)) - 1][1] if able else 0
            assert got[k] == [x for x in able if x[1] >= last]


def test_schedules_step_in_batches_and_best_goes_down_in_bounds():
    """All schedules fill the same columns with batches of any size; queries share the steps of a best-first search."""
    rng = np.random.default_rng(11)
    seqs = [rng.integers(1, 5, 200).astype(np.uint8) for _ in range(20)]
    s = scoring.unit(Alphabet("abcd"))
    index = ShardIndex.build(seqs, range(20), 128)
    queries = [Query(k, rng.integers(1, 5, 6 + 5 * k).astype(np.uint8), 5) for k in range(6)]
    work, steps = set(), {}
    for schedule in ("level", "best", "depth"):
        c = Counters()
        far = [x[4] for x in engine.settle(index, queries, s, schedule, counters=c)]
        assert far == sorted(far)
        steps[schedule] = len(far)
        work.add((tuple(sorted(c.columns.items())), tuple(sorted(c.live.items()))))
    assert len(work) == 1
    alone = sum(len(list(engine.settle(index, [q], s, "best"))) for q in queries)
    assert steps["best"] < alone


def test_seeds_grow_to_the_best_sum_before_they_drop():
    rng, s = np.random.default_rng(21), scoring.unit(NUCLEOTIDES, 2, -1, -2)
    codes, q = rng.integers(0, 5, 300).astype(np.uint8), rng.integers(1, 5, 12).astype(np.int64)
    t, i = rng.integers(0, 300, 200), rng.integers(0, 12, 200)
    for side in (1, -1):
        for drop in (None, 0, 3):
            got = word_seed._grow(codes, q, t, i, side, s, drop)
            for k in range(200):
                total = best = 0
                a, b = int(i[k]) + side, int(t[k]) + side
                while 0 <= a < 12 and 0 <= b < 300 and codes[b] and (drop is None or total >= best - drop):
                    total += int(s.pair[q[a], codes[b]])
                    best, a, b = max(best, total), a + side, b + side
                assert got[k] == best
