"""DuckDB SQL for the catalogue: sequences, the full matrix as a recursive fold, and what is built on it.

The matrix is filled one target symbol at a time for all pairs at once; the column is a list, its
skip chain a running maximum over the list.
"""

from __future__ import annotations

FOLD = "regexp_replace(lower({0}), '[^a-z]', '', 'g')"

SEQUENCES = {
    "events": "SELECT user_id AS seq_id, string_agg(event_type[1], '' ORDER BY ts, event_id) AS seq FROM events GROUP BY user_id",
    "supplier": "SELECT l_suppkey AS seq_id, string_agg(CASE l_returnflag || l_linestatus WHEN 'AO' THEN 'a' WHEN 'AF' THEN 'b' WHEN 'RO' THEN 'c' WHEN 'RF' THEN 'd' WHEN 'NO' THEN 'e' WHEN 'NF' THEN 'f' END, '' ORDER BY l_shipdate, l_orderkey, l_linenumber) AS seq FROM lineitem GROUP BY l_suppkey",
    "part": "SELECT l_partkey AS seq_id, string_agg(CASE l_returnflag || l_linestatus WHEN 'AO' THEN 'a' WHEN 'AF' THEN 'b' WHEN 'RO' THEN 'c' WHEN 'RF' THEN 'd' WHEN 'NO' THEN 'e' WHEN 'NF' THEN 'f' END, '' ORDER BY l_shipdate, l_orderkey, l_linenumber) AS seq FROM lineitem GROUP BY l_partkey",
    "orders": "SELECT o_custkey AS seq_id, string_agg(o_orderpriority[1], '' ORDER BY o_orderdate, o_orderkey) AS seq FROM orders GROUP BY o_custkey",
    "names": "SELECT p_partkey AS seq_id, lower(p_name) AS seq FROM part",
    "urls": "SELECT page_id AS seq_id, lower(url) AS seq FROM pages",
    "documents": f"SELECT doc_id AS seq_id, {FOLD.format('text')} AS seq FROM documents WHERE length({FOLD.format('text')}) > 0",
    "user_turns": f"SELECT conv_id * 1000 + turn AS seq_id, {FOLD.format('text')} AS seq FROM conversations WHERE role = 'user'",
    "page_text": "SELECT page_id AS seq_id, regexp_replace(lower(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<script.*?</script>', ' ', 'g'), '(?is)<style.*?</style>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')), '[^a-z]', '', 'g') AS seq FROM pages",
    "vectors": "SELECT vec_id AS seq_id, array_to_string(list_transform(embedding, lambda x: chr(97 + greatest(0, least(7, CAST(floor((CAST(x AS DOUBLE) + 0.32e0) / 0.08e0) AS INT))))), '') AS seq FROM embeddings",
}

MOTIFS = f"""SELECT query_id, substr(t, CAST((item_id * 13 + j * 29) % (length(t) - m + 1) + 1 AS INT), m) AS q, m FROM (
  SELECT item_id * 3 + j AS query_id, item_id, j, {FOLD.format('text')} AS t,
    CAST(6 + (50 * u * u * u * u) // 96059601 AS INT) AS m
  FROM (SELECT item_id, text, j, (item_id * 37 + j * 61) % 100 AS u FROM benchmark, (SELECT unnest([0, 1, 2]) AS j)) WHERE item_id * 3 + j < 100)"""


def nearly_exact(source: str) -> str:
    """CTEs up to hits of the motifs under scores +1 and -1 that lose one point at most, as patterns: the motif itself, the
    motif less a symbol at either end, or with one symbol put in."""
    return f"""WITH seqs AS ({SEQUENCES[source]}), motifs AS ({MOTIFS}),
queries AS (SELECT query_id, q, m, array_to_string(list_concat([q[2:], q[:m - 1]], list_transform(range(1, m), lambda i: q[:i] || '.' || q[i + 1:])), '|') AS p FROM motifs),
hits AS (SELECT CAST(query_id AS BIGINT) AS query_id, CAST(seq_id AS BIGINT) AS seq_id, CAST(CASE WHEN contains(seq, q) THEN m ELSE m - 1 END AS INT) AS score FROM queries, seqs WHERE regexp_matches(seq, p))"""


def values(rows: list[tuple]) -> str:
    """(query_id, q, floor) rows as SQL."""
    body = ", ".join(f"({i}, '{q}', {s})" for i, q, s in rows)
    return f"SELECT CAST(c0 AS BIGINT) AS query_id, c1 AS q, CAST(c2 AS INT) AS floor FROM (VALUES {body}) AS v(c0, c1, c2)"


def cuts(source: str, rows: list[tuple[int, int, int, int]], floor: str, alphabet: str = "", flip: int | None = None) -> str:
    """Queries cut from sequences, as sources.tables.slices does."""
    body = ", ".join(map(str, rows))
    q = "substr(s.seq, v.c2 + 1, v.c3)"
    if flip is not None:
        q = f"(left({q}, {flip}) || translate(substr({q}, {flip + 1}, 1), '{alphabet}', '{alphabet[1:] + alphabet[0]}') || substr({q}, {flip + 2}))"
    return f"SELECT CAST(c0 AS BIGINT) AS query_id, {q} AS q, {floor} AS floor FROM (VALUES {body}) AS v(c0, c1, c2, c3) JOIN ({SEQUENCES[source]}) s ON s.seq_id = v.c1"


def pair(scheme: str) -> str:
    """Score of query symbol a against target symbol c."""
    return {
        "U": "CASE WHEN a = c THEN 1 ELSE -1 END", "D2": "CASE WHEN a = c THEN 2 ELSE -1 END", "ordinal": "2 - abs(ascii(a) - ascii(c))",
    }.get(scheme, scheme)


def hits(source: str, queries: str, scheme: str = "U", gap: int = 1, affine: tuple[int, int] | None = None) -> str:
    """CTEs whose last one is hits(query_id, seq_id, score)."""
    s = pair(scheme).replace(" a ", " q[i] ").replace("(a)", "(q[i])").replace(" c ", " seq[j + 1] ").replace("(c)", "(seq[j + 1])").replace("= c", "= seq[j + 1]")
    if affine is None:
        base = f"list_transform(range(1, m + 1), lambda i: [greatest(0, (CASE WHEN i > 1 THEN col[i - 1] ELSE 0 END) + ({s}), col[i] - {gap})])"
        new = f"list_reduce({base}, lambda x, y: list_append(x, greatest(y[1], x[-1] - {gap})))"
        return f"""WITH RECURSIVE seqs AS ({SEQUENCES.get(source, source)}), queries AS ({queries}),
dp AS (
  SELECT query_id, seq_id, q, seq, floor, CAST(length(q) AS INT) AS m, 0 AS j, list_transform(range(0, length(q)), lambda i: 0) AS col, 0 AS best FROM queries, seqs
  UNION ALL
  SELECT query_id, seq_id, q, seq, floor, m, j + 1, new, greatest(best, list_max(new)) FROM (SELECT *, CAST({new} AS INT[]) AS new FROM dp WHERE j < length(seq))),
hits AS (SELECT CAST(query_id AS BIGINT) AS query_id, CAST(seq_id AS BIGINT) AS seq_id, CAST(max(best) AS INT) AS score FROM dp GROUP BY query_id, seq_id HAVING max(best) >= max(floor))"""
    o, e = affine
    gaps = f"list_transform(range(1, m + 1), lambda i: greatest(gap[i] - {e}, col[i] - {o}))"
    base = f"list_transform(range(1, m + 1), lambda i: [greatest(0, (CASE WHEN i > 1 THEN col[i - 1] ELSE 0 END) + ({s}), ngap[i])])"
    # The first element carries the query gap while the list grows.
    new = f"list_reduce({base}, lambda x, y: list_concat([greatest(x[1] - {e}, x[-1] - {o})], list_append(x[2:], greatest(y[1], greatest(x[1] - {e}, x[-1] - {o})))), [-1000, 0])"
    return f"""WITH RECURSIVE seqs AS ({SEQUENCES.get(source, source)}), queries AS ({queries}),
dp AS (
  SELECT query_id, seq_id, q, seq, floor, CAST(length(q) AS INT) AS m, 0 AS j, list_transform(range(0, length(q)), lambda i: 0) AS col, list_transform(range(0, length(q)), lambda i: -1000) AS gap, 0 AS best FROM queries, seqs
  UNION ALL
  SELECT query_id, seq_id, q, seq, floor, m, j + 1, new[3:], ngap, greatest(best, list_max(new[3:])) FROM (
    SELECT *, CAST({new} AS INT[]) AS new FROM (SELECT *, CAST({gaps} AS INT[]) AS ngap FROM dp WHERE j < length(seq)))),
hits AS (SELECT CAST(query_id AS BIGINT) AS query_id, CAST(seq_id AS BIGINT) AS seq_id, CAST(max(best) AS INT) AS score FROM dp GROUP BY query_id, seq_id HAVING max(best) >= max(floor))"""


def select_hits(source: str, queries: str, scheme: str = "U", gap: int = 1, affine: tuple[int, int] | None = None, then: str = "SELECT query_id, seq_id, score FROM hits") -> str:
    return hits(source, queries, scheme, gap, affine) + "\n" + then
