"""The catalogue: one query for each method, variant, baseline, measure and workload, with its SQL.

`ranked` keys search the index, `full_dp` keys fill the whole matrix; both have the same SQL, which
is the exactness test. Parameters are fixed so that the SQL can repeat them.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ranked_align import bounds, kernel, scoring, stats
from ranked_align import alphabet as A
from ranked_align.index import build, delta, layout, partition, suffix
from ranked_align.operators import full_dp, metrics, report, word_seed
from ranked_align.plans import oracle as O
from ranked_align.scoring import Affine
from ranked_align.search import by_evalue, exact, online, relational, router, shardlocal
from ranked_align.search.engine import Query
from ranked_align.session import checkpointed
from ranked_align.sources import tables as T
from ranked_align.streaming import windows

Fn = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Fn] = {}
ORACLE: dict[str, str] = {}


def register(name: str, sql: str | None = None) -> Callable[[Fn], Fn]:
    def add(fn: Fn) -> Fn:
        QUERIES[name] = fn
        if sql is not None:
            ORACLE[name] = sql
        return fn

    return add


U = lambda a: scoring.unit(a)
D2 = lambda a: scoring.unit(a, 2, -1, -2)

# Query sets: (query_id, text, threshold), or cuts (query_id, seq_id, start, length).
NAME_QUERIES = [(k, q, 4) for k, q in enumerate(["red bolt", "blu widget", "smal ring", "hot gizmo", "widgetgear", "bolt", "xyz", "large"])]
NAME_QUERIES = [(k, q, min(s, len(q)) if q != "xyz" else 3) for k, q, s in NAME_QUERIES]
URL_QUERIES = [(0, "blog.thes", 6), (1, "www.example", 6), (2, "spam-farm", 6), (3, "cheap-pills", 6)]
EVENT_CUTS = [(k, k, 5 * k, 8 + k + (k > 3)) for k in range(6)]
EVENT_CUTS = [(k, s, a, min(n, 14)) for k, s, a, n in EVENT_CUTS]
ORDER_QUERIES = [(0, "123451", 4), (1, "555555", 4), (2, "142434", 4), (3, "325114", 4)]
PART_CUTS = [(k, k, 2, 10) for k in range(4)]
SUPPLIER_CUTS = [(k, k, 20 * k, 12) for k in range(3)]
MELODY_CUTS = [(k, k, 10, 12) for k in range(4)]


def _fixed(rows, scheme) -> list[Query]:
    return [Query(i, scheme.alphabet.codes(q), s) for i, q, s in rows]


def _event_queries(spark, d, scheme, floor: int = 14) -> list[Query]:
    return shardlocal.queries_of(T.slices(T.events(spark, d), EVENT_CUTS, A.EVENTS.symbols, 3), scheme, floor)


def _motifs(spark, d, scheme, lost: int) -> list[Query]:
    """All motifs, with thresholds `lost` points under the best score of a unit scheme."""
    return shardlocal.queries_of(T.motifs(spark, d).withColumn("min_score", F.col("m") - lost), scheme)


def _index(sequences: DataFrame, alphabet) -> DataFrame:
    return build.by_sequence(build.spread(sequences), alphabet)


#: SQL of keys that count the rows on which two searches differ.
SAME_SQL = "SELECT CAST(0 AS BIGINT) AS differing, TRUE AS some"


EVENT_SQL = O.cuts("events", EVENT_CUTS, "14", A.EVENTS.symbols, 3)

# --- worked example ---------------------------------------------------------------------------

_QUERY = "vcpe"
_NEW = "list_reduce(list_transform(range(1, 5), lambda i: [greatest({low}, (CASE WHEN i > 1 THEN col[i - 1] ELSE {top} END) + (CASE WHEN q[i] = {c} THEN 1 ELSE -1 END), col[i] - 1)]), lambda x, y: list_append(x, greatest(y[1], x[-1] - 1)))"
_CELLS = f"""WITH RECURSIVE q AS (SELECT '{_QUERY}' AS q), seqs AS ({O.SEQUENCES['events']}),
dp AS (SELECT seq_id, seq, 0 AS j, [0, 0, 0, 0] AS col FROM seqs UNION ALL
  SELECT seq_id, seq, j + 1, CAST({_NEW.format(low=0, top=0, c='seq[j + 1]')} AS INT[]) FROM dp, q WHERE j < length(seq))
SELECT seq_id, CAST(i AS INT) AS i, CAST(j AS INT) AS j, CAST(col[i] AS INT) AS g FROM dp, (SELECT unnest([1, 2, 3, 4]) AS i) WHERE j > 0"""


@register("example_full_dp", _CELLS)
def example_full_dp(spark, d):
    """The whole matrix of a short query with each user's events, cell by cell."""
    s = U(A.EVENTS)
    return full_dp.cells(T.events(spark, d), s.alphabet.codes(_QUERY), s)


# The least and greatest suffix of a first symbol share the label of its arc. A cell lives if it is positive and its
# value and the rest of the query exceed the path's best.
_TRACE = f"""WITH RECURSIVE q AS (SELECT '{_QUERY}' AS q), x AS (SELECT substr(seq, CAST(p AS INT)) AS w FROM (SELECT seq, unnest(range(1, length(seq) + 1)) AS p FROM ({O.SEQUENCES['events']}))),
arc AS (SELECT min(w) AS a, max(w) AS b FROM x GROUP BY w[1]),
paths AS (SELECT left(a, CAST(list_max(list_transform(range(1, least(length(a), length(b)) + 1), lambda k: CASE WHEN left(a, k) = left(b, k) THEN k ELSE 0 END)) AS INT)) AS path FROM arc),
dp AS (SELECT path, 0 AS d, [0, 0, 0, -16384] AS col, 0 AS best, 0 AS bound FROM paths UNION ALL
  SELECT path, d + 1, list_transform(range(1, 5), lambda i: CASE WHEN new[i] > 0 AND new[i] + 4 - i > now THEN new[i] ELSE -16384 END), now,
    list_max(list_transform(range(1, 5), lambda i: CASE WHEN new[i] > 0 AND new[i] + 4 - i > now THEN CAST(new[i] + 4 - i AS INT) ELSE -16384 END))
  FROM (SELECT *, greatest(best, list_max(list_transform(range(1, 5), lambda i: CASE WHEN new[i] + 4 - i > best THEN new[i] ELSE 0 END))) AS now
    FROM (SELECT *, CAST({_NEW.format(low=-16384, top='(CASE WHEN d = 0 THEN 0 ELSE -16384 END)', c='path[d + 1]')} AS INT[]) AS new FROM dp, q WHERE d < length(path))))
SELECT path, CAST(greatest(best, bound) AS INT) AS bound, CAST(CASE WHEN best >= bound THEN best ELSE list_max(col) END AS INT) AS tip_best, CASE WHEN best >= bound THEN 'SETTLED' ELSE 'OPEN' END AS status FROM dp WHERE d = length(path)"""


@register("example_trace", _TRACE)
def example_trace(spark, d):
    """Entries after the arcs of the root of the tree of all users' events; one row an arc."""
    import os

    import numpy as np

    s = U(A.EVENTS)
    q = s.alphabet.codes(_QUERY)
    m, rest = len(q), bounds.rest_gain(q, s)
    step = kernel.Stepper([q.astype(np.int64)], [rest], [1], s)
    ends = layout.root_arcs(_index(T.events(spark, d), A.EVENTS), A.EVENTS).groupBy("symbol").agg(F.min("first").alias("a"), F.max("last").alias("b"))
    rows = []
    for a, b in ends.select("a", "b").collect():  # a row for each symbol of the alphabet
        path = os.path.commonprefix([a, b])
        col, best, zero = step.start(), np.zeros(1, step.dtype), np.zeros(1, np.int64)
        for c in s.alphabet.codes(path):
            col, _, best, bound, *_ = step.step(zero, zero, col[:m + 1], None, best, np.array([c], np.int64))
        settled = best[0] >= bound[0]
        rows.append((path, int(best[0] if settled else bound[0]), int(best[0] if settled else col[:, 0].max()), "SETTLED" if settled else "OPEN"))
    return spark.createDataFrame(rows, "path string, bound int, tip_best int, status string")


# --- data model, bounds, statistics ------------------------------------------------------------

_ALL = O.FOLD.format("text")


@register("symbol_freq", f"WITH s AS (SELECT unnest(string_split({_ALL}, '')) AS symbol FROM documents) SELECT symbol, count(*) AS cnt, round(count(*) / sum(count(*)) OVER (), 9) AS share FROM s WHERE symbol <> '' GROUP BY symbol")
def symbol_freq(spark, d):
    return metrics.symbol_counts(T.documents(spark, d)).groupBy("symbol").agg(F.sum("cnt").alias("cnt")).withColumn("share", F.round(F.col("cnt") / F.sum("cnt").over(Window.partitionBy()), 9))


@register("kgram_histogram", f"WITH s AS (SELECT {_ALL} AS t FROM documents), p AS (SELECT t, unnest(range(1, length(t) + 1)) AS p FROM s) SELECT substr(t, p, 3) AS prefix, count(*) AS cnt FROM p GROUP BY 1")
def kgram_histogram(spark, d):
    return partition.histogram(T.documents(spark, d), 3)


_SUFFIX = "WITH s AS (SELECT min(p_partkey) AS seq_id, lower(p_name) AS seq FROM part GROUP BY lower(p_name)), x AS (SELECT seq_id, CAST(unnest(range(0, length(seq))) AS INT) AS pos, seq FROM s), w AS (SELECT seq_id, pos, substr(seq, pos + 1) AS w FROM x)"


@register("suffix_ranks", _SUFFIX + ", r AS (SELECT *, row_number() OVER (ORDER BY w, seq_id, pos) AS rank, lag(w) OVER (ORDER BY w, seq_id, pos) AS above FROM w) SELECT seq_id, pos, rank, CAST(coalesce(list_max(list_transform(range(0, least(length(w), length(above)) + 1), lambda k: CASE WHEN left(w, k) = left(above, k) THEN k ELSE 0 END)), 0) AS INT) AS lcp FROM r")
def suffix_ranks(spark, d):
    return suffix.suffix_ranks(T.names(spark, d).groupBy("seq").agg(F.min("seq_id").alias("seq_id")), 64)


@register("tree_shape", _SUFFIX + """, n AS (SELECT DISTINCT w || chr(1) || CAST(seq_id AS VARCHAR) || '.' AS w, w AS bare FROM w),
p AS (SELECT DISTINCT left(bare, k) AS path, CASE WHEN k < length(bare) THEN bare[k + 1] ELSE '$' || w END AS next FROM n, (SELECT unnest(range(0, 65)) AS k) WHERE k <= length(bare)),
b AS (SELECT path, count(*) AS c FROM p GROUP BY path)
SELECT CAST(count(*) AS BIGINT) AS inner_nodes, (SELECT count(*) FROM n) AS leaves FROM b WHERE c > 1 OR path = ''""")
def tree_shape(spark, d):
    """Compact tree of the distinct part names in one shard, end marks of equal suffixes as leaves of their own."""
    names = T.names(spark, d).groupBy("seq").agg(F.min("seq_id").alias("seq_id"))
    raw = layout.raw_nodes(build.by_sequence(names.coalesce(1), A.WORDS, 128))
    # Equal suffixes share a leaf interval: it is a node with one leaf a suffix, unless its parent is that node already.
    many = F.col("is_leaf") & (F.col("hi") - F.col("lo") > 1) & ~F.col("at_end")
    return raw.agg(F.sum(F.when(~F.col("is_leaf") | many, 1).otherwise(0)).cast("bigint").alias("inner_nodes"), F.sum(F.when(F.col("is_leaf"), F.col("hi") - F.col("lo")).otherwise(0)).cast("bigint").alias("leaves"))


@register("rest_gain_vectors", f"SELECT CAST(query_id AS BIGINT) AS query_id, CAST(i AS INT) AS i, CAST((m - i) * g AS INT) AS rest, scheme FROM ({O.MOTIFS}), (VALUES ('U', 1), ('D2', 2)) AS s(scheme, g), LATERAL (SELECT unnest(range(0, m + 1)) AS i)")
def rest_gain_vectors(spark, d):
    q = T.motifs(spark, d)
    parts = [q.select("query_id", F.posexplode(bounds.rest_gain_col(F.col("q"), s)).alias("i", "rest"), F.lit(n).alias("scheme")) for n, s in (("U", U(A.LETTERS)), ("D2", D2(A.LETTERS)))]
    return parts[0].unionByName(parts[1])


_E = [1, 10, 100, 1000, 20000]


@register("min_score_table", f"SELECT query_id, e, greatest(1, CAST(ceil((ln(0.1e0 * m * 1000000e0) - ln(CAST(e AS DOUBLE))) / {math.log(4)!r}e0 - 1e-12) AS INT)) AS min_score FROM ({O.MOTIFS}), (SELECT unnest({_E}) AS e)")
def min_score_table(spark, d):
    model = stats.ChanceModel(math.log(4), 0.1)
    q = T.motifs(spark, d).select("query_id", "m", F.explode(F.array(*map(F.lit, _E))).alias("e"))
    return q.select("query_id", "e", stats.min_score_col(F.col("e").cast("double"), F.col("m"), F.lit(1_000_000.0), model).alias("min_score"))


@register("lambda_unit", f"WITH f AS (SELECT c, count(*) AS n FROM (SELECT unnest(string_split(seq, '')) AS c FROM ({O.SEQUENCES['events']})) WHERE c <> '' GROUP BY c), p AS (SELECT sum((n / t) * (n / t)) AS p FROM f, (SELECT sum(n) AS t FROM f)) SELECT round(p, 6) AS p, round(ln((1 - p) / p), 6) AS lambda FROM p")
def lambda_unit(spark, d):
    chars = T.events(spark, d).select(F.explode(F.filter(F.split("seq", ""), lambda c: c != "")).alias("c")).groupBy("c").count()
    freqs = {r["c"]: r["count"] for r in chars.collect()}
    total = sum(freqs.values())
    p = sum((n / total) ** 2 for n in freqs.values())
    lam = stats.fit(freqs, U(A.EVENTS)).lam
    return spark.createDataFrame([(round(p, 6), round(lam, 6))], "p double, lambda double")


@register("length_class_counts", f"SELECT kind || ':' || CASE WHEN m < cut THEN 'short' ELSE 'long' END AS class, count(*) AS cnt FROM ({O.MOTIFS}), (VALUES ('protein', 15), ('nucleotide', 20)) AS k(kind, cut) GROUP BY 1")
def length_class_counts(spark, d):
    q = T.motifs(spark, d)
    parts = [q.select(F.concat(F.lit(f"{k}:"), T.length_class(F.col("m"), c)).alias("class")) for k, c in (("protein", 15), ("nucleotide", 20))]
    return parts[0].unionByName(parts[1]).groupBy("class").agg(F.count("*").alias("cnt"))


@register("exact_find_docs", "SELECT item_id, doc_id, CAST(instr(d.text, b.text) AS INT) AS pos FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def exact_find_docs(spark, d):
    return exact.contains(T.table(spark, d, "documents"), T.table(spark, d, "benchmark"))


@register("exact_find_names", "SELECT CAST(query_id AS BIGINT) AS query_id, p_partkey AS seq_id, CAST(p AS INT) AS pos FROM (SELECT p_partkey, lower(p_name) AS s, unnest(range(0, length(p_name))) AS p FROM part) JOIN (VALUES (0, 'bolt'), (1, 'red'), (2, 'e w')) AS q(query_id, q) ON substr(s, CAST(p + 1 AS INT), length(q)) = q")
def exact_find_names(spark, d):
    s = U(A.WORDS)
    return exact.find(_index(T.names(spark, d), A.WORDS), _fixed([(0, "bolt", 1), (1, "red", 1), (2, "e w", 1)], s))


# --- exact searches: index and full matrix under the same SQL --------------------------------------

_NAMES_SQL = O.select_hits("names", O.values(NAME_QUERIES))
_EVENTS_SQL = O.select_hits("events", EVENT_SQL, "D2", 2)


@register("names_ranked", _NAMES_SQL)
def names_ranked(spark, d):
    s = U(A.WORDS)
    return shardlocal.ranked_search(_index(T.names(spark, d), A.WORDS), _fixed(NAME_QUERIES, s), s)


@register("names_full_dp", _NAMES_SQL)
def names_full_dp(spark, d):
    s = U(A.WORDS)
    return full_dp.score(T.names(spark, d), _fixed(NAME_QUERIES, s), s)


@register("names_full_dp_sql", _NAMES_SQL)
def names_full_dp_sql(spark, d):
    s = U(A.WORDS)
    return full_dp.score_sql(T.names(spark, d), _fixed(NAME_QUERIES, s), s)


_DISTINCT = "SELECT min(p_partkey) AS seq_id, lower(p_name) AS seq FROM part GROUP BY lower(p_name)"


@register("names_full_dp_relational", O.select_hits(_DISTINCT, O.values(NAME_QUERIES)))
def names_full_dp_relational(spark, d):
    s = U(A.WORDS)
    return full_dp.score_rel(T.names(spark, d).groupBy("seq").agg(F.min("seq_id").alias("seq_id")), _fixed(NAME_QUERIES, s), s)


@register("names_ranked_relational", O.select_hits(_DISTINCT, O.values(NAME_QUERIES)))
def names_ranked_relational(spark, d):
    s = U(A.WORDS)
    return relational.ranked_search(T.names(spark, d).groupBy("seq").agg(F.min("seq_id").alias("seq_id")), _fixed(NAME_QUERIES, s), s)


@register("events_ranked", _EVENTS_SQL)
def events_ranked(spark, d):
    s = D2(A.EVENTS)
    return shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), _event_queries(spark, d, s), s)


@register("events_ranked_best_first", _EVENTS_SQL)
def events_ranked_best_first(spark, d):
    s = D2(A.EVENTS)
    return shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), _event_queries(spark, d, s), s, schedule="best")


@register("events_ranked_lexical", _EVENTS_SQL)
def events_ranked_lexical(spark, d):
    """Lexical shards, routed by the top of the tree."""
    s = D2(A.EVENTS)
    seqs, q = T.events(spark, d), _event_queries(spark, d, s)
    ranges = checkpointed(build.prefix_ranges(seqs, A.EVENTS, 400))
    ix = build.by_prefix(seqs, A.EVENTS, 48, 400, ranges=ranges)
    return shardlocal.ranked_search(router.route(ix, ranges, q, s), q, s)


@register("events_full_dp", _EVENTS_SQL)
def events_full_dp(spark, d):
    s = D2(A.EVENTS)
    return full_dp.score(T.events(spark, d), _event_queries(spark, d, s), s)


@register("events_no_pruning", O.select_hits("events", O.cuts("events", [(0, 0, 0, 5), (1, 1, 3, 5)], "8"), "D2", 2))
def events_no_pruning(spark, d):
    """The ablation: plain enumeration of the tree down to the depth bound."""
    s = D2(A.EVENTS)
    q = shardlocal.queries_of(T.slices(T.events(spark, d), [(0, 0, 0, 5), (1, 1, 3, 5)]), s, 8)
    return shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), q, s, rules=kernel.PruneRules.none())


@register("delta_union_hits", _EVENTS_SQL)
def delta_union_hits(spark, d):
    s, seqs = D2(A.EVENTS), T.events(spark, d)
    ix = delta.append(_index(seqs.where("seq_id % 2 = 0"), A.EVENTS), seqs.where("seq_id % 2 = 1"), A.EVENTS)
    return shardlocal.ranked_search(ix, _event_queries(spark, d, s), s)


@register("banded_hits", _EVENTS_SQL)
def banded_hits(spark, d):
    s, out = D2(A.EVENTS), None
    for part in online.banded(_index(T.events(spark, d), A.EVENTS), _event_queries(spark, d, s), s):
        out = part if out is None else out.unionByName(part)
    return out


@register("affine_events", O.select_hits("events", EVENT_SQL, "D2", affine=(3, 1)))
def affine_events(spark, d):
    s = D2(A.EVENTS).with_gap(Affine(3, 1))
    return shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), _event_queries(spark, d, s), s)


@register("affine_full_dp", O.select_hits("events", EVENT_SQL, "D2", affine=(3, 1)))
def affine_full_dp(spark, d):
    s = D2(A.EVENTS).with_gap(Affine(3, 1))
    return full_dp.score(T.events(spark, d), _event_queries(spark, d, s), s)


@register("orders_ranked", O.select_hits("orders", O.values(ORDER_QUERIES)))
def orders_ranked(spark, d):
    s = U(A.PRIORITIES)
    return shardlocal.ranked_search(_index(T.orders(spark, d), A.PRIORITIES), _fixed(ORDER_QUERIES, s), s)


@register("part_flags_ranked", O.select_hits("part", O.cuts("part", PART_CUTS, "14"), "D2", 2))
def part_flags_ranked(spark, d):
    s, seqs = D2(A.FLAGS), T.flags(spark, d, "l_partkey")
    return shardlocal.ranked_search(_index(seqs, A.FLAGS), shardlocal.queries_of(T.slices(seqs, PART_CUTS), s, 14), s)


_SUPPLIER_SQL = O.select_hits("supplier", O.cuts("supplier", [(k, k, a, n) for k, _, a, n in SUPPLIER_CUTS], "20"), "D2", 2)


def _supplier_hits(spark, d) -> DataFrame:
    s, seqs = D2(A.FLAGS), T.flags(spark, d)
    return shardlocal.ranked_search(_index(seqs, A.FLAGS), shardlocal.queries_of(T.slices(seqs, SUPPLIER_CUTS), s, 20), s)


@register("supplier_flags_ranked", _SUPPLIER_SQL)
def supplier_flags_ranked(spark, d):
    return _supplier_hits(spark, d)


@register("urls_ranked", O.select_hits("urls", O.values(URL_QUERIES)))
def urls_ranked(spark, d):
    s = U(A.PRINTABLE)
    return shardlocal.ranked_search(_index(T.urls(spark, d), A.PRINTABLE), _fixed(URL_QUERIES, s), s)


@register("melody_ranked", O.select_hits("vectors", O.cuts("vectors", MELODY_CUTS, "18"), "ordinal", 2))
def melody_ranked(spark, d):
    s, seqs = scoring.ordinal(A.STEPS), T.vectors(spark, d)
    return shardlocal.ranked_search(_index(seqs, A.STEPS), shardlocal.queries_of(T.slices(seqs, MELODY_CUTS), s, 18), s)


@register("motif_exact_whole", f"SELECT CAST(query_id AS BIGINT) AS query_id, CAST(seq_id AS BIGINT) AS seq_id, CAST(m AS INT) AS score FROM ({O.MOTIFS}) JOIN ({O.SEQUENCES['documents']}) ON contains(seq, q)")
def motif_exact_whole(spark, d):
    """The most selective search, all motifs over whole documents: it finds what exact search finds."""
    s = U(A.LETTERS)
    return shardlocal.ranked_search(_index(T.documents(spark, d), A.LETTERS), _motifs(spark, d, s, 0), s)


@register("motif_near_whole", O.nearly_exact("documents") + " SELECT * FROM hits")
def motif_near_whole(spark, d):
    """All motifs over whole documents, one point under the best score."""
    s = U(A.LETTERS)
    return shardlocal.ranked_search(_index(T.documents(spark, d), A.LETTERS), _motifs(spark, d, s, 1), s)


def vowel_scheme() -> scoring.ScoringScheme:
    """A second matrix for letters: equal 3, both vowels 1, else -2; skips -3."""
    import numpy as np

    n = A.LETTERS.size
    vowel = np.isin(np.arange(n), [0, 4, 8, 14, 20])
    return scoring.from_matrix(A.LETTERS, np.where(np.eye(n, dtype=bool), 3, np.where(vowel[:, None] & vowel, 1, -2)), -3, -3)


def _matrix2_queries(spark, d, s) -> list[Query]:
    return shardlocal.queries_of(T.motifs(spark, d).withColumn("min_score", 3 * F.col("m") - 6), s)


@register("motif_ranked_matrix2")
def motif_ranked_matrix2(spark, d):
    """All motifs over whole documents under another matrix."""
    s = vowel_scheme()
    return shardlocal.ranked_search(_index(T.documents(spark, d), A.LETTERS), _matrix2_queries(spark, d, s), s)


@register("matrix2_exact_diff", SAME_SQL)
def matrix2_exact_diff(spark, d):
    s = vowel_scheme()
    return metrics.differing(motif_ranked_matrix2(spark, d), full_dp.score(build.spread(T.documents(spark, d)), _matrix2_queries(spark, d, s), s))


@register("conversation_hits", O.nearly_exact("user_turns") + " SELECT * FROM hits")
def conversation_hits(spark, d):
    s = U(A.LETTERS)
    return shardlocal.ranked_search(_index(T.conversations(spark, d, "user"), A.LETTERS), _motifs(spark, d, s, 1), s)


@register("page_hits", O.nearly_exact("page_text") + " SELECT * FROM hits")
def page_hits(spark, d):
    s = U(A.LETTERS)
    return shardlocal.ranked_search(_index(T.page_text(spark, d), A.LETTERS), _motifs(spark, d, s, 1), s)


@register("skip_vectors_diff", SAME_SQL)
def skip_vectors_diff(spark, d):
    """Skip scores of their own for each symbol and direction: index and full matrix agree."""
    import numpy as np

    n = A.EVENTS.size
    s = scoring.from_matrix(A.EVENTS, np.where(np.eye(n, dtype=bool), 3, -2), [-1, -2, -3, -2, -1], [-3, -1, -2, -4, -2])
    q = _event_queries(spark, d, s, 18)
    return metrics.differing(shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), q, s), full_dp.score(T.events(spark, d), q, s))


# --- ranking, chance, heuristic, relational reports --------------------------------------------------

@register("topk_per_query", O.select_hits("events", EVENT_SQL, "D2", 2, then="SELECT query_id, seq_id, score, CAST(rank AS INT) AS rank FROM (SELECT *, rank() OVER (PARTITION BY query_id ORDER BY score DESC) AS rank FROM hits) WHERE rank <= 5"))
def topk_per_query(spark, d):
    s = D2(A.EVENTS)
    top = shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), _event_queries(spark, d, s), s, top_k=5)
    return top.withColumn("rank", F.rank().over(Window.partitionBy("query_id").orderBy(F.desc("score"))))


@register("evalue_hits", O.select_hits("events", EVENT_SQL, "D2", 2, then="SELECT h.query_id, seq_id, score, round(0.1e0 * length(q) * n * exp(-0.7e0 * score), 9) AS e_value FROM hits h JOIN queries USING (query_id), (SELECT CAST(count(*) AS DOUBLE) AS n FROM events) WHERE 0.1e0 * length(q) * n * exp(-0.7e0 * score) <= 10"))
def evalue_hits(spark, d):
    s = D2(A.EVENTS)
    q = _event_queries(spark, d, s)
    hits = shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), q, s)
    lengths = spark.createDataFrame([(x.query_id, len(x.codes)) for x in q], "query_id bigint, m int")
    out = report.with_e_value(hits, lengths, _symbols(T.events(spark, d)), stats.ChanceModel(0.7, 0.1), 10.0)
    return out.withColumn("e_value", F.round("e_value", 9))


def _symbols(sequences: DataFrame) -> int:
    return sequences.agg(F.coalesce(F.sum(F.length("seq")), F.lit(0))).first()[0]


@register("length_adjusted_ranking", O.select_hits("events", EVENT_SQL, "D2", 2, then="""SELECT h.query_id, h.seq_id, score,
  round(0.1e0 * greatest(1e0, length(q) - cut) * greatest(1e0, length(seq) - cut) * exp(-0.7e0 * score), 9) AS e_value
  FROM hits h JOIN (SELECT *, greatest(0e0, ln(greatest(0.1e0 * length(q) * (SELECT count(*) FROM events), 1e0))) AS cut FROM queries) USING (query_id) JOIN seqs s ON s.seq_id = h.seq_id"""))
def length_adjusted_ranking(spark, d):
    s = D2(A.EVENTS)
    out = by_evalue.search(_index(T.events(spark, d), A.EVENTS), _event_queries(spark, d, s), s, stats.ChanceModel(0.7, 0.1, 1.0), _symbols(T.events(spark, d)))
    return out.withColumn("e_value", F.round("e_value", 9))


# All diagonal runs through a shared word: best sum to the right of a seed, best sum to the left, and the word itself.
_SEED = """, qw AS (SELECT query_id, q, floor, CAST(unnest(range(1, length(q) - 2)) AS INT) AS i FROM queries),
tw AS (SELECT seq_id, seq, CAST(unnest(range(1, length(seq) - 2)) AS INT) AS t FROM seqs),
seeds AS (SELECT query_id, seq_id, q, seq, floor, i, t FROM qw JOIN tw ON substr(q, i, 4) = substr(seq, t, 4)),
grown AS (SELECT query_id, seq_id, floor, 8
  + greatest(0, coalesce(list_max(list_transform(range(1, least(length(q) - i - 3, length(seq) - t - 3) + 1), lambda k: CAST(list_sum(list_transform(range(1, k + 1), lambda x: CASE WHEN q[i + 3 + x] = seq[t + 3 + x] THEN 2 ELSE -1 END)) AS INT))), 0))
  + greatest(0, coalesce(list_max(list_transform(range(1, least(i, t)), lambda k: CAST(list_sum(list_transform(range(1, k + 1), lambda x: CASE WHEN q[i - x] = seq[t - x] THEN 2 ELSE -1 END)) AS INT))), 0)) AS s FROM seeds),
seed_hits AS (SELECT CAST(query_id AS BIGINT) AS query_id, CAST(seq_id AS BIGINT) AS seq_id, CAST(max(s) AS INT) AS score FROM grown GROUP BY query_id, seq_id HAVING max(s) >= max(floor))"""


@register("seed_hits_events", O.hits("events", EVENT_SQL, "D2", 2) + _SEED + " SELECT query_id, seq_id, score FROM seed_hits")
def seed_hits_events(spark, d):
    s = D2(A.EVENTS)
    return word_seed.search(T.events(spark, d), _event_queries(spark, d, s), s, 4)


@register("missed_by_seed", O.hits("events", EVENT_SQL, "D2", 2) + _SEED + " SELECT query_id, seq_id, score FROM hits ANTI JOIN seed_hits USING (query_id, seq_id)")
def missed_by_seed(spark, d):
    s = D2(A.EVENTS)
    q = _event_queries(spark, d, s)
    return metrics.missed(shardlocal.ranked_search(_index(T.events(spark, d), A.EVENTS), q, s), word_seed.search(T.events(spark, d), q, s, 4))


@register("hits_by_nation", O.select_hits("supplier", O.cuts("supplier", SUPPLIER_CUTS, "20"), "D2", 2, then="SELECT r_name, n_name, count(*) AS hits, max(score) AS best FROM hits JOIN supplier ON s_suppkey = seq_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)"))
def hits_by_nation(spark, d):
    hits, n, r = _supplier_hits(spark, d), T.table(spark, d, "nation"), T.table(spark, d, "region")
    s = T.table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    # Nations and regions are fixed small tables; the optimiser broadcasts them by size.
    joined = hits.join(s, F.col("seq_id") == F.col("s_suppkey")).join(n, F.col("n_nationkey") == F.col("s_nationkey")).join(r, F.col("r_regionkey") == F.col("n_regionkey"))
    return joined.rollup("r_name", "n_name").agg(F.count("*").alias("hits"), F.max("score").alias("best"))


@register("quality_hits", ORACLE["motif_near_whole"].replace("SELECT * FROM hits", "SELECT query_id, seq_id, score FROM hits WHERE seq_id IN (SELECT doc_id FROM labels WHERE quality = 1) AND seq_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)"))
def quality_hits(spark, d):
    labels = T.table(spark, d, "labels")
    good, bad = labels.where("quality = 1").select(F.col("doc_id").alias("seq_id")), labels.where("toxic = 1").select(F.col("doc_id").alias("seq_id"))
    return motif_near_whole(spark, d).join(good, "seq_id", "left_semi").join(bad, "seq_id", "left_anti").select("query_id", "seq_id", "score")


@register("hits_cube_lang_source", ORACLE["motif_near_whole"].replace("SELECT * FROM hits", "SELECT lang, source, count(*) AS hits FROM hits JOIN documents ON doc_id = seq_id GROUP BY CUBE (lang, source)"))
def hits_cube_lang_source(spark, d):
    docs = T.table(spark, d, "documents").select(F.col("doc_id").alias("seq_id"), "lang", "source")
    return motif_near_whole(spark, d).join(docs, "seq_id").cube("lang", "source").agg(F.count("*").alias("hits"))


_PIECES = "SELECT {0}, string_agg(event_type[1], '' ORDER BY ts, event_id) AS seq FROM ({1}) GROUP BY {0}"


def _window_sql(keys: str, inner: str) -> str:
    """Best score of the pattern in each window's sequence; a row number stands for the window meanwhile."""
    rows = f"SELECT row_number() OVER (ORDER BY {keys}) AS seq_id, * FROM ({_PIECES.format(keys, inner)})"
    return O.hits(f"SELECT seq_id, seq FROM ({rows})", O.values([(0, windows.PATTERN, 0)]), "D2", 2) + f", w AS ({rows}) SELECT {keys}, score FROM hits JOIN w USING (seq_id)"


@register("tumbling_alignment", _window_sql("user_id, window_start", "SELECT *, time_bucket(INTERVAL 5 DAY, ts, TIMESTAMP '1970-01-01') AS window_start FROM events"))
def tumbling_alignment(spark, d):
    return windows.windowed(T.table(spark, d, "events"), "5 days")


@register("sliding_alignment", _window_sql("user_id, window_start", "SELECT *, time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 1 DAY AS window_start FROM events, (SELECT unnest(range(0, 5)) AS k)"))
def sliding_alignment(spark, d):
    return windows.windowed(T.table(spark, d, "events"), "5 days", "1 day")


@register("session_alignment", _window_sql("user_id, window_start", "SELECT *, min(ts) OVER (PARTITION BY user_id, grp) AS window_start FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS grp FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events))"))
def session_alignment(spark, d):
    return windows.sessions(T.table(spark, d, "events"), "6 hours")


# --- workloads and measures on whole passages (rows only) ------------------------------------------

def _model(spark, d, scheme) -> tuple[stats.ChanceModel, int]:
    freq = {r["symbol"]: r["cnt"] for r in symbol_freq(spark, d).collect()}
    return stats.fit(freq, scheme), int(sum(freq.values()))


def passage_setup(spark, d, e: float = 20000.0):
    """The motif queries with thresholds for the scaled E value, their scheme, the chance model and the corpus size."""
    s = U(A.LETTERS)
    model, n = _model(spark, d, s)
    e = e * n / 40_000_000
    rows = T.motifs(spark, d).collect()
    queries = [Query(r.query_id, s.alphabet.codes(r.q), min(len(r.q), model.min_score(e, r.m, n))) for r in rows]
    return s, queries, model, n


def passage_index(spark, d) -> DataFrame:
    return _index(T.passages(spark, d), A.LETTERS)


def _fine_index(spark, d) -> DataFrame:
    """The passages' index in more and smaller shards, for a search of it in the task that builds it."""
    return build.by_sequence(build.spread(T.passages(spark, d), 1 << 18), A.LETTERS)


@register("motif_ranked")
def motif_ranked(spark, d):
    s, q, _, _ = passage_setup(spark, d)
    return shardlocal.ranked_search(passage_index(spark, d), q, s)


@register("motif_full_dp")
def motif_full_dp(spark, d):
    s, q, _, _ = passage_setup(spark, d)
    return full_dp.score(build.spread(T.passages(spark, d)), q, s)


@register("motif_exact_diff", SAME_SQL)
def motif_exact_diff(spark, d):
    """Rows on which the index search and the full matrix differ, over the whole motif workload."""
    return metrics.differing(motif_ranked(spark, d), motif_full_dp(spark, d))


@register("motif_order_breaks", "SELECT CAST(0 AS BIGINT) AS breaks, TRUE AS some")
def motif_order_breaks(spark, d):
    """Answers that come out after one of a lower score, over the first 100 of every motif."""
    s, q, _, _ = passage_setup(spark, d)
    from pyspark.sql import Row

    ranks: dict[int, int] = {}
    out = []
    for row in online.iterate(_fine_index(spark, d), q, s, 100):
        ranks[row.query_id] = ranks.get(row.query_id, 0) + 1
        out.append(Row(query_id=row.query_id, rank=ranks[row.query_id], score=row.score))  # the order of arrival
    rows = spark.createDataFrame(out, "query_id bigint, rank int, score int")
    return metrics.unsorted(rows).agg(F.count("*").alias("breaks")).crossJoin(rows.agg((F.count("*") > 0).alias("some")))  # one row each


@register("columns_equal_by_schedule", "SELECT CAST(0 AS BIGINT) AS differing, TRUE AS some")
def columns_equal_by_schedule(spark, d):
    """Queries for which level, best-first and depth order fill different numbers of columns."""
    s, q, _, _ = passage_setup(spark, d)
    # Best-first steps are small, and fewer in larger shards; a task that builds a shard searches it by all orders.
    index = build.by_sequence(build.spread(T.passages(spark, d)), A.LETTERS, shard_symbols=2 * build.SHARD_SYMBOLS)
    out = shardlocal.counted(index, q, s, ("level", "best", "depth"))
    each = out.groupBy("query_id").agg(F.count_distinct(F.struct("columns", "live_cells")).alias("n"), F.sum("columns").alias("c"))
    return each.agg(F.sum(F.when(F.col("n") > 1, 1).otherwise(0)).cast("bigint").alias("differing"), (F.sum("c") > 0).alias("some"))


@register("motif_ranked_whole")
def motif_ranked_whole(spark, d):
    """All motifs over uncut documents, with the passages' thresholds: a match across a passage's end counts too."""
    s, q, _, _ = passage_setup(spark, d)
    return shardlocal.ranked_search(_index(T.documents(spark, d), A.LETTERS), q, s)


@register("motif_full_dp_whole")
def motif_full_dp_whole(spark, d):
    s, q, _, _ = passage_setup(spark, d)
    return full_dp.score(build.spread(T.documents(spark, d)), q, s)


@register("motif_whole_diff", SAME_SQL)
def motif_whole_diff(spark, d):
    return metrics.differing(motif_ranked_whole(spark, d), motif_full_dp_whole(spark, d))


@register("motif_word_seed")
def motif_word_seed(spark, d):
    s, q, _, _ = passage_setup(spark, d)
    return word_seed.search(build.spread(T.passages(spark, d)), q, s, 3, drop=5)


@register("columns_by_length")
def columns_by_length(spark, d):
    s, q, _, n = passage_setup(spark, d)
    return metrics.by_length(metrics.columns(passage_index(spark, d), q, s, n))


@register("extra_hits_pct")
def extra_hits_pct(spark, d):
    s, q, _, _ = passage_setup(spark, d)
    return metrics.extra_pct(shardlocal.ranked_search(passage_index(spark, d), q, s), word_seed.search(build.spread(T.passages(spark, d)), q, s, 3, drop=5))


@register("evalue_sweep")
def evalue_sweep(spark, d):
    s, q, model, n = passage_setup(spark, d)
    return metrics.sweep_e(passage_index(spark, d), q, s, model, n, [e * n / 40_000_000 for e in _E])


def _strong(spark, d) -> tuple[DataFrame, list[Query], scoring.ScoringScheme]:
    """The index of all passages, in shards that only the documents decide, and all motifs at three quarters of the best score."""
    s, q, _, n = passage_setup(spark, d)
    strong = [Query(x.query_id, x.codes, max(1, -(-3 * len(x.codes) // 4))) for x in q]
    document = F.shiftright("seq_id", 24)
    dealt = T.passages(spark, d).withColumn("shard", F.pmod(F.xxhash64(document), F.lit(max(1, -(-n // build.SHARD_SYMBOLS)))))
    return build.by_number(dealt, A.LETTERS), strong, s


@register("pool_sweep")
def pool_sweep(spark, d):
    return metrics.pool_sweep(*_strong(spark, d))


@register("pool_hit_ratio")
def pool_hit_ratio(spark, d):
    return metrics.clock_hits(*_strong(spark, d), (16, 8, 4, 2)).drop("part")


@register("online_curve")
def online_curve(spark, d):
    s, q, _, _ = passage_setup(spark, d)
    one = [x for x in q if x.query_id == 1][0]
    return metrics.emission(checkpointed(passage_index(spark, d)), one, s)


@register("index_space")
def index_space(spark, d):
    return build.space(passage_index(spark, d))


@register("tree_layout")
def tree_layout(spark, d):
    return layout.level_order(layout.raw_nodes(build.by_sequence(T.names(spark, d).groupBy("seq").agg(F.min("seq_id").alias("seq_id")).coalesce(1), A.WORDS)))


@register("lexical_ranges", f"""WITH d AS MATERIALIZED (SELECT {_ALL} AS t FROM documents), g AS (SELECT t, unnest(range(1, length(t) + 1)) AS p FROM d), h AS (SELECT substr(t, p, 5) AS w, count(*) AS n FROM g GROUP BY 1), s AS (SELECT w, n, sum(n) OVER (PARTITION BY left(w, 2)) AS a, sum(n) OVER (PARTITION BY left(w, 3)) AS b, sum(n) OVER (PARTITION BY left(w, 4)) AS c FROM h),
r AS (SELECT left(w, CASE WHEN a <= 100000 THEN 2 WHEN b <= 100000 THEN 3 WHEN c <= 100000 THEN 4 ELSE 5 END) AS prefix, CAST(sum(n) AS BIGINT) AS cnt FROM s GROUP BY 1)
SELECT prefix, cnt, CAST(floor((sum(cnt) OVER (ORDER BY prefix) - cnt) / 100000) AS BIGINT) AS shard, CAST(ceil(cnt / 100000) AS INT) AS parts FROM r""")
def lexical_ranges(spark, d):
    return partition.choose_ranges(partition.adaptive_histogram(T.documents(spark, d), 100_000, 2, 5), 100_000)


@register("aligned_scores", _EVENTS_SQL)
def aligned_scores(spark, d):
    """The score of the traced operations of every event answer, where its spans fit them."""
    ops = lambda c: F.length("ops") - F.length(F.replace("ops", F.lit(c), F.lit("")))
    fits = (F.col("q_end") - F.col("q_start") == F.length("ops") - ops("d")) & (F.col("t_end") - F.col("t_start") == F.length("ops") - ops("i"))
    return aligned_hits(spark, d).where(fits).select("query_id", "seq_id", (2 * ops("=") - ops("x") - 2 * (ops("d") + ops("i"))).cast("int").alias("score"))


@register("aligned_hits")
def aligned_hits(spark, d):
    """Spans and operations of the event answers."""
    s = D2(A.EVENTS)
    q = _event_queries(spark, d, s)
    seqs = T.events(spark, d)
    return full_dp.align(shardlocal.ranked_search(_index(seqs, A.EVENTS), q, s), seqs, q, s)


# --- more variants, layouts and relational keys -------------------------------------------------------

def near_copy_pairs(spark, d, lead: int = 20) -> DataFrame:
    """Symbol pairs (a, b) of whole documents of one length that start alike, place by place: input of log-odds scores."""
    docs = T.documents(spark, d).where(F.length("seq") >= lead).withColumn("key", F.substring("seq", 1, lead)).withColumn("size", F.length("seq"))
    base = docs.groupBy("key", "size").agg(F.min_by("seq", "seq_id").alias("base"), F.min("seq_id").alias("first"))
    both = docs.join(base, ["key", "size"]).where(F.col("seq_id") != F.col("first"))
    cells = F.arrays_zip(F.split("base", "").alias("a"), F.split("seq", "").alias("b"))
    return both.select(F.explode(cells).alias("x")).select("x.a", "x.b").where("a <> '' and b <> ''")


def log_odds_scheme(spark, d) -> scoring.ScoringScheme:
    return scoring.log_odds(A.LETTERS, near_copy_pairs(spark, d), 1.0)


@register("log_odds_scores", f"""WITH docs AS (SELECT *, left(seq, 20) AS key, length(seq) AS size FROM ({O.SEQUENCES['documents']}) WHERE length(seq) >= 20),
base AS (SELECT key, size, arg_min(seq, seq_id) AS base, min(seq_id) AS first FROM docs GROUP BY key, size),
x AS (SELECT base[p] AS a, seq[p] AS b FROM (SELECT base, seq, unnest(range(1, size + 1)) AS p FROM docs JOIN base USING (key, size) WHERE seq_id <> first)),
n AS (SELECT a, b, count(*) AS n FROM x GROUP BY a, b), l AS (SELECT chr(CAST(97 + k AS INT)) AS c FROM range(26) r(k)),
g AS (SELECT p.c AS a, q.c AS b, 1e0 + coalesce(n.n, 0) AS n FROM l p CROSS JOIN l q LEFT JOIN n ON n.a = p.c AND n.b = q.c),
y AS (SELECT g.a, g.b, (g.n + h.n) / 2e0 AS n FROM g JOIN g h ON h.a = g.b AND h.b = g.a), j AS (SELECT a, b, n / (SELECT sum(n) FROM y) AS p FROM y),
s AS (SELECT a, sum(p) AS p FROM j GROUP BY a),
o AS (SELECT j.a, j.b, least(17, greatest(-17, CAST(round(log2(j.p / (s.p * t.p))) AS INT))) AS score FROM j JOIN s ON s.a = j.a JOIN s t ON t.a = j.b)
SELECT a, b, CAST(CASE WHEN a = b THEN greatest(score, 1) ELSE score END AS INT) AS score FROM o""")
def log_odds_scores(spark, d):
    return log_odds_scheme(spark, d).frame(spark)


def _log_odds_queries(spark, d, s) -> list[Query]:
    out = []
    for r in T.motifs(spark, d).collect():
        codes = s.alphabet.codes(r.q)
        out.append(Query(r.query_id, codes, max(1, int(0.7 * bounds.rest_gain(codes, s).max()))))
    return out


@register("motif_ranked_log_odds")
def motif_ranked_log_odds(spark, d):
    """All motifs over whole documents under the log-odds matrix of the corpus."""
    s = log_odds_scheme(spark, d)
    return shardlocal.ranked_search(_index(T.documents(spark, d), A.LETTERS), _log_odds_queries(spark, d, s), s)


@register("motif_full_dp_log_odds")
def motif_full_dp_log_odds(spark, d):
    s = log_odds_scheme(spark, d)
    return full_dp.score(build.spread(T.documents(spark, d)), _log_odds_queries(spark, d, s), s)


@register("log_odds_exact_diff", SAME_SQL)
def log_odds_exact_diff(spark, d):
    return metrics.differing(motif_ranked_log_odds(spark, d), motif_full_dp_log_odds(spark, d))


@register("chance_fit")
def chance_fit(spark, d):
    """lambda, K by simulation and relative entropy of the event symbols under two schemes."""
    chars = T.events(spark, d).select(F.explode(F.filter(F.split("seq", ""), lambda c: c != "")).alias("c")).groupBy("c").count()
    freqs = {r["c"]: r["count"] for r in chars.collect()}
    rows = []
    for name, s in (("unit", U(A.EVENTS)), ("D2", scoring.unit(A.EVENTS, 2, -2, -2))):
        m = stats.fit(freqs, s)
        rows.append((name, m.lam, stats.estimate_k(s, freqs, m), m.h))
    return spark.createDataFrame(rows, "scheme string, lambda double, k double, h double")


def _seeded(**options) -> Fn:
    def run(spark, d):
        s = D2(A.EVENTS)
        return word_seed.search(T.events(spark, d), _event_queries(spark, d, s), s, 3, **options)

    return run


def _seed_sql(seeds: str, grow: str) -> str:
    """Heuristic answers over three-letter words; seeds: which pairs (i, t) of all aligned words seed; grow: best sum of a list of scores."""
    side = lambda n, q, t: f"({grow.replace('SCORES', f'list_transform(range(1, {n} + 1), lambda k: CASE WHEN q[{q}] = seq[{t}] THEN 2 ELSE -1 END)')})"
    return f""", qw AS (SELECT query_id, q, floor, CAST(unnest(range(1, length(q) - 1)) AS INT) AS i FROM queries),
tw AS (SELECT seq_id, seq, CAST(unnest(range(1, length(seq) - 1)) AS INT) AS t FROM seqs),
aligned AS (SELECT *, CAST(q[i] = seq[t] AS INT) + CAST(q[i + 1] = seq[t + 1] AS INT) + CAST(q[i + 2] = seq[t + 2] AS INT) AS same FROM qw, tw),
words AS (SELECT * FROM aligned WHERE same = 3), kept AS ({seeds}),
grown AS (SELECT query_id, seq_id, floor, 3 * same - 3 + {side('least(length(q) - i - 2, length(seq) - t - 2)', 'i + 2 + k', 't + 2 + k')} + {side('least(i, t) - 1', 'i - k', 't - k')} AS s FROM kept)
SELECT CAST(query_id AS BIGINT) AS query_id, CAST(seq_id AS BIGINT) AS seq_id, CAST(max(s) AS INT) AS score FROM grown GROUP BY query_id, seq_id HAVING max(s) >= max(floor)"""


_GROW = "greatest(0, coalesce(list_max(list_transform(range(1, len(SCORES) + 1), lambda n: list_sum((SCORES)[1:n]))), 0))"
#: State [sum, best, going]: growth ends once the sum is more than 3 under the best.
_DROP = "list_reduce(list_transform(SCORES, lambda x: [x, 0, 0]), lambda a, x: CASE WHEN a[3] = 0 THEN a ELSE [a[1] + x[1], greatest(a[2], a[1] + x[1]), CASE WHEN a[1] + x[1] >= greatest(a[2], a[1] + x[1]) - 3 THEN 1 ELSE 0 END] END, [0, 0, 1])[2]"
_LAG = "SELECT *, t - lag(t) OVER (PARTITION BY query_id, seq_id, t - i ORDER BY t) AS gap FROM words"
_EVENT_CTES = f"WITH seqs AS ({O.SEQUENCES['events']}), queries AS ({EVENT_SQL})"
register("seed_dropped_events", _EVENT_CTES + _seed_sql(f"SELECT * FROM ({_LAG}) WHERE gap IS NULL OR gap > 1", _DROP))(_seeded(drop=3))
register("seed_neighbour_events", _EVENT_CTES + _seed_sql("SELECT * FROM aligned WHERE same >= 2", _GROW))(_seeded(similar=3))
register("seed_two_hit_events", _EVENT_CTES + _seed_sql(f"SELECT * FROM ({_LAG}) WHERE gap <= 10", _GROW))(_seeded(two_hit=10))
register("seed_gapped_events")(_seeded(gapped=True))


@register("time_by_length")
def time_by_length(spark, d):
    """Mean seconds a query of the index search and of the full matrix by query length: all motifs over all passages."""
    s, queries, _, _ = passage_setup(spark, d)
    passages = checkpointed(build.spread(T.passages(spark, d)))
    index = checkpointed(build.by_sequence(passages, A.LETTERS))
    by_m: dict[int, list[Query]] = {}
    for q in queries:
        by_m.setdefault(len(q.codes), []).append(q)
    log = []
    for m, part in sorted(by_m.items()):
        for engine, run in (("ranked", lambda part=part: shardlocal.ranked_search(index, part, s).count()), ("full_dp", lambda part=part: full_dp.score(passages, part, s).count())):
            spent = metrics.timed(run)[0] / len(part)
            log += [(engine, q.query_id, m, spent) for q in part]
    return metrics.time_by_length(spark.createDataFrame(log, "engine string, query_id bigint, m int, s double"))


@register("evalue_sweep_table")
def evalue_sweep_table(spark, d):
    from ranked_align.operators import relations

    s, q, model, n = passage_setup(spark, d)
    scaled = [e * n / 40_000_000 for e in _E]
    swept = metrics.sweep_e(passage_index(spark, d), q, s, model, n, scaled)
    named = swept.withColumn("e", F.round(F.col("e") * 40_000_000 / n))
    return relations.sweep_table(named, [float(e) for e in _E])


def _events_in_order(spark, d) -> DataFrame:
    """One shard of all users whatever their number, in the order of their ids, ordered to the longest sequence."""
    seqs = checkpointed(T.events(spark, d))
    longest = seqs.agg(F.coalesce(F.max(F.length("seq")), F.lit(0))).first()[0]
    return build.by_sequence(seqs.coalesce(1).sortWithinPartitions("seq_id"), A.EVENTS, max(build.DEPTH, longest + 1), build.ONE_SHARD)


# Leaves are the distinct suffixes; a leaf hangs on the longest prefix that it shares with a neighbour in their order.
_LEAVES = f"""WITH RECURSIVE seqs AS (SELECT *, sum(length(seq) + 1) OVER (ORDER BY seq_id) - length(seq) - 1 AS base FROM ({O.SEQUENCES['events']})),
x AS (SELECT substr(seq, CAST(p + 1 AS INT)) AS w, base + p AS place FROM (SELECT seq, base, unnest(range(0, length(seq))) AS p FROM seqs)),
w AS (SELECT w, CAST(min(place) AS BIGINT) AS position FROM x GROUP BY w),
n AS (SELECT *, coalesce(lag(w) OVER (ORDER BY w), '') AS above, coalesce(lead(w) OVER (ORDER BY w), '') AS below FROM w),
c AS (SELECT *, coalesce(list_max(list_transform(range(1, least(length(w), length(above)) + 1), lambda k: CASE WHEN left(w, k) = left(above, k) THEN k ELSE 0 END)), 0) AS up,
  coalesce(list_max(list_transform(range(1, least(length(w), length(below)) + 1), lambda k: CASE WHEN left(w, k) = left(below, k) THEN k ELSE 0 END)), 0) AS down FROM n),
leaf AS (SELECT w, position, left(w, CAST(greatest(up, down) AS INT)) AS parent FROM c),
inner_ AS (SELECT DISTINCT left(w, CAST(up AS INT)) AS path FROM c)"""


@register("leaf_layout", _LEAVES + " SELECT CAST(0 AS BIGINT) AS shard, position, coalesce(lead(position) OVER (PARTITION BY parent ORDER BY w), -1) AS right_sibling FROM leaf")
def leaf_layout(spark, d):
    return layout.leaves(layout.raw_nodes(_events_in_order(spark, d)))


@register("clustered_leaf_layout", _LEAVES + """, lev AS (SELECT a.path, count(b.path) AS lev FROM inner_ a LEFT JOIN inner_ b ON length(b.path) < length(a.path) AND left(a.path, length(b.path)) = b.path GROUP BY a.path)
SELECT CAST(0 AS BIGINT) AS shard, row_number() OVER (ORDER BY lev, parent, w) - 1 AS slot, position FROM leaf JOIN lev ON path = parent""")
def clustered_leaf_layout(spark, d):
    return layout.clustered_leaves(layout.raw_nodes(_events_in_order(spark, d))).drop("parent")


@register("symbol_blocks", f"WITH n AS (SELECT sum(length(seq) + 1) AS n FROM ({O.SEQUENCES['events']})) SELECT CAST(0 AS BIGINT) AS shard, CAST(k AS BIGINT) AS block_no, CAST(least(2048, n - 2048 * k) AS INT) AS n_bytes FROM (SELECT n, unnest(range(0, CAST(ceil(n / 2048) AS BIGINT))) AS k FROM n)")
def symbol_blocks(spark, d):
    blocks = layout.symbols(_events_in_order(spark, d))
    return blocks.select("shard", "block_no", F.octet_length("codes").alias("n_bytes"))


@register("encoded_names", "SELECT p_partkey AS seq_id, array_to_string(list_transform(string_split(lower(p_name), ''), lambda c: CASE WHEN c = ' ' THEN 1 ELSE ascii(c) - 95 END), ',') AS codes FROM part")
def encoded_names(spark, d):
    return A.WORDS.encode(T.names(spark, d), "seq").select("seq_id", F.array_join("codes", ",").alias("codes"))


@register("name_occurrences", "SELECT CAST(query_id AS BIGINT) AS query_id, p_partkey AS seq_id, CAST(p AS INT) AS pos, CAST(length(q) AS INT) AS score FROM (SELECT p_partkey, lower(p_name) AS s, unnest(range(0, length(p_name))) AS p FROM part) JOIN (VALUES (0, 'bolt'), (1, 'red'), (2, 'e w')) AS q(query_id, q) ON substr(s, CAST(p + 1 AS INT), length(q)) = q")
def name_occurrences(spark, d):
    """Every place where a settled path starts; under the highest threshold these are the exact occurrences."""
    s = U(A.WORDS)
    return report.all_occurrences(_index(T.names(spark, d), A.WORDS), _fixed([(0, "bolt", 4), (1, "red", 3), (2, "e w", 3)], s), s)


@register("leaf_range_hits", _EVENTS_SQL)
def leaf_range_hits(spark, d):
    """Answers as a range join of settled intervals with suffix ranks."""
    from ranked_align.operators import relations

    s = D2(A.EVENTS)
    index = checkpointed(_index(T.events(spark, d), A.EVENTS))
    return relations.leaves_under(report.all_paths(index, _event_queries(spark, d, s), s), layout.ranks(index)).groupBy("query_id", "seq_id").agg(F.max("score").alias("score"))


@register("fixed_prefix_counts", f"SELECT substr(seq, CAST(p AS INT), 2) AS prefix, count(*) AS cnt FROM (SELECT seq, unnest(range(1, length(seq) + 1)) AS p FROM ({O.SEQUENCES['events']})) GROUP BY 1")
def fixed_prefix_counts(spark, d):
    return partition.fixed_prefix(T.events(spark, d), 2, 8).groupBy("prefix").agg(F.count("*").alias("cnt"))


@register("answering_sequences", O.select_hits("events", EVENT_SQL, "D2", 2, then="SELECT query_id, count(DISTINCT seq_id) AS n_seqs, TRUE AS estimate_near FROM hits GROUP BY query_id"))
def answering_sequences(spark, d):
    out = metrics.answering(events_ranked(spark, d))
    return out.select("query_id", "n_seqs", (F.abs(F.col("n_seqs_approx") - F.col("n_seqs")) <= 1 + 0.1 * F.col("n_seqs")).alias("estimate_near"))


@register("score_quantiles", O.select_hits("events", EVENT_SQL, "D2", 2, then="SELECT query_id, quantile_cont(score, 0.25e0) AS low, quantile_cont(score, 0.5e0) AS mid, quantile_cont(score, 0.75e0) AS high, round(stddev_samp(score), 6) AS sd FROM hits GROUP BY query_id"))
def score_quantiles(spark, d):
    q = lambda x: F.percentile("score", F.lit(x))
    return events_ranked(spark, d).groupBy("query_id").agg(q(0.25).alias("low"), q(0.5).alias("mid"), q(0.75).alias("high"), F.round(F.stddev_samp("score"), 6).alias("sd"))


@register("answers_of_both", O.hits("events", EVENT_SQL, "D2", 2) + _SEED + " SELECT *, 'both' AS found FROM (SELECT query_id, seq_id, score FROM hits INTERSECT SELECT * FROM seed_hits) UNION ALL SELECT *, 'exact' FROM (SELECT query_id, seq_id, score FROM hits EXCEPT SELECT * FROM seed_hits) UNION ALL SELECT *, 'heuristic' FROM (SELECT * FROM seed_hits EXCEPT SELECT query_id, seq_id, score FROM hits)")
def answers_of_both(spark, d):
    """Set operations between the index search and the heuristic."""
    a, b = events_ranked(spark, d).select("query_id", "seq_id", "score"), seed_hits_events(spark, d).select("query_id", "seq_id", "score")
    named = lambda x, n: x.withColumn("found", F.lit(n))
    return named(a.intersect(b), "both").unionByName(named(a.subtract(b), "exact")).unionByName(named(b.subtract(a), "heuristic"))


@register("event_properties", """SELECT event_type, count(*) AS n, CAST(sum(k) AS BIGINT) AS total, max('{"k":' || k || '}') AS top FROM (SELECT event_type, CAST(regexp_extract(props, '"k": *([0-9]+)', 1) AS BIGINT) AS k FROM events) GROUP BY event_type""")
def event_properties(spark, d):
    """Properties in JSON: parsed, summed and written again."""
    k = F.from_json(F.col("props"), "struct<k: bigint>")["k"]
    rows = T.table(spark, d, "events").select("event_type", k.alias("k"))
    return rows.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("total"), F.max(F.to_json(F.struct("k"))).alias("top"))


@register("online_page", O.select_hits("names", O.values(NAME_QUERIES), then="SELECT query_id, seq_id, score, CAST(rank AS INT) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, seq_id) AS rank FROM hits) WHERE rank > 10 AND rank <= 20"))
def online_page(spark, d):
    return online.page(names_ranked(spark, d), 10, 10)


@register("exact_beside_heuristic", O.hits("events", EVENT_SQL, "D2", 2) + _SEED + " SELECT query_id, seq_id, coalesce(h.score, -1) AS exact_score, coalesce(s.score, -1) AS other_score FROM hits h FULL JOIN seed_hits s USING (query_id, seq_id)")
def exact_beside_heuristic(spark, d):
    from ranked_align.operators import relations

    both = relations.side_by_side(events_ranked(spark, d), seed_hits_events(spark, d))
    return both.fillna(-1, ["exact_score", "other_score"])


@register("last_purchase_before_error", "SELECT e.event_id, e.user_id, p.value AS last_value FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT user_id, ts, value FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts")
def last_purchase_before_error(spark, d):
    from ranked_align.operators import relations

    ev = T.table(spark, d, "events")
    left = ev.where("event_type = 'error'").select("event_id", "user_id", "ts")
    right = ev.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought"), "value")
    return relations.as_of(left, right, "user_id", "ts", "bought", "value").select("event_id", "user_id", "last_value")


@register("clicks_before_purchase", "SELECT c.user_id, count(*) AS n FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 6 HOUR GROUP BY c.user_id")
def clicks_before_purchase(spark, d):
    from ranked_align.operators import relations

    ev = T.table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    left = ev.where("event_type = 'click'").select("user_id", F.col("ts").alias("clicked"))
    right = ev.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought"))
    return relations.within(left, right, "user_id", "clicked", "bought", 6 * 3600).groupBy("user_id").agg(F.count("*").alias("n"))
