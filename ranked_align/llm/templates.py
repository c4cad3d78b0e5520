"""Line dedup by a fixed-depth log-template tree, in DataFrame functions only.

A line's tokens are its words; a token with a digit is a variable field, <*>. The tree's levels are
the token count and the first three tokens; the path is the line's leaf. Inside a leaf, a position
keeps a token that recurs there in MIN_DOCS lines of different documents or wordings, and becomes a
variable field too where it does not; the result is the line's template. A template that occurs in
MIN_DOCS documents and has at least STEADY of its fields constant is boilerplate: its lines go.

Data flow: leaves are counted once for each document; only lines of recurring leaves (a small part
of prose) are kept for the rest. Fields are found on distinct wordings, counted before the shuffle, so
a line that stands in a third of all documents is one row a task there. Occurrences meet recurring
leaves and templates by broadcast where these are at most FEW rows, so a hot leaf's occurrences stay
where they are; beyond that the join is shuffled and adaptive execution splits what is skewed. Lines are
named by document and number. Texts are parsed once, into a checkpoint, and shuffled once, for the answer.

Defined cases: a null text has no lines; an empty text has one empty line; lines of fewer than
MIN_TOKENS tokens stay; a line repeated inside one document counts once there; rows that repeat id
and text are one document in the counts and are all answered; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ranked_align.llm import plans

MIN_DOCS, MIN_TOKENS, STEADY = 5, 2, 0.7
#: Rows of 8 to 24 bytes that may be broadcast.
FEW = 1_000_000
_MASK = r"(?:^|(?<=[\x20\x09-\x0D]))[^\x20\x09-\x0D0-9]*+[0-9][^\x20\x09-\x0D]*+"
_ODD = r"[0-9\x09\x0B-\x0D]"
_GAP = r"[\x09\x0B-\x0D][\x20\x09\x0B-\x0D]*|\x20[\x20\x09\x0B-\x0D]+"


def lines_of(text: Column) -> Column:
    return F.when(text.isNull(), F.array().cast("array<string>")).otherwise(F.split(text, "\n", -1))


def _odd(text: Column) -> Column:
    """Whether a text may hold variable tokens or irregular white space: one class scan and one fixed string."""
    return text.rlike(_ODD) | F.contains(text, F.lit("  "))


def _normal(line: Column) -> Column:
    """A line with variable tokens as <*> and single spaces; the costly patterns see odd lines only."""
    whole = F.regexp_replace(F.regexp_replace(line, _MASK, "<*>"), _GAP, " ")
    return F.trim(F.when(_odd(line), whole).otherwise(line))


def _leaf(line: Column) -> Column:
    """Hash of a normal line's path in the tree; null for lines that are never dropped."""
    size = F.length(line) - F.length(F.replace(line, F.lit(" "), F.lit(""))) + 1
    return F.when((line != "") & (size >= MIN_TOKENS), F.xxhash64(size, F.substring_index(line, " ", 3)))


def _parsed(docs: DataFrame) -> DataFrame:
    # The flag is a column of its own, so it is computed once; most texts need no more than trimming.
    flagged = docs.select("_k", "_t", lines_of(F.col("text")).alias("lines"), _odd(F.col("text")).alias("odd"))
    lines = flagged.select("_k", "_t", F.when(F.col("odd"), F.transform("lines", _normal)).otherwise(F.transform("lines", F.trim)).alias("lines"))
    return lines.select("_k", "_t", "lines", F.transform("lines", _leaf).alias("leaves"))


def template_lines(docs: DataFrame, min_docs: int = MIN_DOCS, steady: float = STEADY) -> DataFrame:
    """Boilerplate lines: _k, _t (the document) and line_no (0-based). docs: _k, _t, text."""
    parsed = plans.cut(_parsed(docs))
    leaves = parsed.select(F.explode(F.array_distinct("leaves")).alias("leaf")).where("leaf is not null")
    leaves = plans.cut(leaves.groupBy("leaf").agg(F.count("*").alias("n")).where(F.col("n") >= min_docs).select("leaf"))
    each = parsed.select("_k", "_t", F.posexplode(F.arrays_zip("leaves", "lines")).alias("line_no", "x"))
    each = each.select("_k", "_t", "line_no", F.col("x.leaves").alias("leaf"), F.col("x.lines").alias("line")).where("leaf is not null")
    each = each.join(plans.small(leaves, FEW), "leaf", "left_semi").withColumn("form", F.xxhash64(F.lit(3), "line"))
    counted = each.select("leaf", "form", "_k", "_t").distinct().groupBy("leaf", "form").agg(F.count("*").alias("n"))
    forms = each.select("leaf", "form", "line").distinct().join(counted, ["leaf", "form"])
    cells = forms.select("leaf", "form", "n", F.posexplode(F.split("line", " ", -1)).alias("k", "t"))
    fields = cells.where("t <> '<*>'").groupBy("leaf", "k", "t").agg(F.sum("n").alias("m")).where(F.col("m") >= min_docs).select("leaf", "k", "t", F.lit(1).alias("steady"))
    kept = cells.join(fields, ["leaf", "k", "t"], "left")
    name = F.when(F.col("steady") == 1, F.xxhash64("k", "t"))
    again = F.when(F.col("steady") == 1, F.xxhash64(F.lit(9), "k", "t"))
    wide = kept.groupBy("leaf", "form").agg(
        F.count("*").alias("size"), F.coalesce(F.sum("steady"), F.lit(0)).alias("n_steady"),
        F.sum(F.shiftright(name, 24)).alias("a"), F.sum(F.shiftright(again, 24)).alias("b"),
    )
    wide = plans.cut(wide.where(F.col("n_steady") >= steady * F.col("size")).select("leaf", "form", F.xxhash64("leaf", "a", "b").alias("template")))
    named = each.select("leaf", "form", "_k", "_t", "line_no").join(plans.small(wide, FEW), ["leaf", "form"]).select("template", "_k", "_t", "line_no")
    recurring = named.select("template", "_k", "_t").distinct().groupBy("template").agg(F.count("*").alias("n")).where(F.col("n") >= min_docs).select("template")
    return named.join(plans.small(plans.cut(recurring), FEW), "template", "left_semi").select("_k", "_t", "line_no")


def _left(lines: Column, gone: Column) -> Column:
    """The lines whose numbers are not among the sorted `gone`: one flag a line, so the work is linear."""
    flags = F.transform(gone, lambda g, i: F.concat(F.array_repeat(F.lit(False), (g - F.when(i > 0, F.element_at(gone, i)).otherwise(F.lit(-1)) - 1).cast("int")), F.array(F.lit(True))))
    return F.transform(F.filter(F.arrays_zip(lines.alias("line"), F.flatten(flags).alias("out")), lambda x: ~F.coalesce(x["out"], F.lit(False))), lambda x: x["line"])


def drop_templates(docs: DataFrame, min_docs: int = MIN_DOCS, steady: float = STEADY) -> DataFrame:
    """Rows doc_id, n_lines, n_dropped, kept_text: the lines left, joined by line feeds."""
    base = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), plans.ordered_id().alias("_k"), F.xxhash64(F.col("text").cast("string")).alias("_t"), F.col("text").cast("string").alias("text"))
    gone = template_lines(base, min_docs, steady).groupBy("_k", "_t").agg(F.array_sort(F.collect_set("line_no")).alias("gone"))
    out = base.join(gone, ["_k", "_t"], "left").select("doc_id", lines_of(F.col("text")).alias("lines"), F.coalesce("gone", F.array().cast("array<int>")).alias("gone"))
    left = F.when(F.size("gone") == 0, F.col("lines")).otherwise(_left(F.col("lines"), F.col("gone")))
    return out.select("doc_id", F.size("lines").cast("bigint").alias("n_lines"), F.size("gone").cast("bigint").alias("n_dropped"), F.array_join(left, "\n").alias("kept_text"))


def digest(docs: DataFrame) -> DataFrame:
    """Rows doc_id, n_lines, n_dropped, kept_sha256."""
    out = drop_templates(docs)
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text"), 256).alias("kept_sha256"))


ORACLE = r"""
WITH d AS (SELECT doc_id, dense_rank() OVER (ORDER BY doc_id NULLS FIRST, text NULLS FIRST) AS rid, CASE WHEN text IS NULL THEN CAST([] AS VARCHAR[]) ELSE string_split(text, chr(10)) END AS lines FROM documents),
e AS (SELECT rid, unnest(lines) AS line, generate_subscripts(lines, 1) AS line_no FROM (SELECT DISTINCT rid, lines FROM d)),
t AS (SELECT rid, line_no, list_transform(list_filter(string_split_regex(line, '[\x20\x09-\x0D]+'), lambda x: x <> ''), lambda x: CASE WHEN regexp_matches(x, '[0-9]') THEN '<*>' ELSE x END) AS tokens FROM e),
f AS (SELECT *, {'n': len(tokens), 'a': coalesce(tokens[1], ''), 'b': coalesce(tokens[2], ''), 'c': coalesce(tokens[3], '')} AS leaf FROM t WHERE len(tokens) >= 2),
g AS (SELECT leaf FROM f GROUP BY leaf HAVING count(DISTINCT rid) >= 5),
h AS (SELECT f.* FROM f SEMI JOIN g USING (leaf)),
forms AS (SELECT leaf, tokens, count(DISTINCT rid) AS n FROM h GROUP BY leaf, tokens),
cells AS (SELECT leaf, tokens, n, unnest(tokens) AS t, generate_subscripts(tokens, 1) AS k FROM forms),
fields AS (SELECT leaf, k, t FROM cells WHERE t <> '<*>' GROUP BY leaf, k, t HAVING sum(n) >= 5),
marked AS (SELECT c.leaf, c.tokens, list(CASE WHEN x.t IS NULL THEN '<*>' ELSE c.t END ORDER BY c.k) AS template, count(x.t) AS n_steady, count(*) AS size
           FROM cells c LEFT JOIN fields x ON c.leaf = x.leaf AND c.k = x.k AND c.t = x.t GROUP BY c.leaf, c.tokens),
named AS (SELECT h.rid, h.line_no, h.leaf, m.template FROM h JOIN marked m ON h.leaf = m.leaf AND h.tokens = m.tokens WHERE m.n_steady >= 0.7e0 * m.size),
again AS (SELECT leaf, template FROM named GROUP BY leaf, template HAVING count(DISTINCT rid) >= 5),
gone AS (SELECT rid, list(DISTINCT line_no) AS gone FROM named SEMI JOIN again USING (leaf, template) GROUP BY rid)
SELECT d.doc_id, CAST(len(d.lines) AS BIGINT) AS n_lines, CAST(coalesce(len(g.gone), 0) AS BIGINT) AS n_dropped,
  sha256(coalesce(array_to_string(list_transform(list_filter(generate_series(1, len(d.lines)), lambda i: g.gone IS NULL OR NOT list_contains(g.gone, i)), lambda i: d.lines[i]), chr(10)), '')) AS kept_sha256
FROM d LEFT JOIN gone g ON d.rid = g.rid
"""
