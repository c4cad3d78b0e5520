"""Language ID: blended-spectrum presence kernels, Nystroem landmarks, one-versus-rest kernel ridge regression.

Texts are lower-cased and everything but letters (and bytes above 0x7F) becomes one space. A text's
set X holds its n-grams of 1 to ORDER bytes, hashed into SPACE cells; the kernel of two texts is
|X and Z| / sqrt(|X| |Z|). With landmarks Z1..Zm, features are K(x, Z) K(Z, Z)^(-1/2), and a ridge
regression is fitted for each language against the rest. The kernel is linear in presence, so
landmarks, whitening and regression multiply out to one matrix (SPACE x languages), and a batch of
texts is scored by one product of its sparse presence matrix with that matrix.

The regressions have no intercept but start from "no" (-1): a text that shares nothing with a
language's landmarks gets -1 from it, however many languages there are. So the best value says
whether any language is clear: a text of at least ENOUGH n-grams whose best value is under CLEAR
(gibberish, or a language that was not learned) is rejected by known(); shorter texts cannot be judged.

The model is fitted on a bounded sample: PER_LANG rows of a language (fewer if there are so many
languages that they pass SAMPLE, but LEAST_ROWS at least), taken by the hash of the id, rows of at most
SAMPLE_CHARS code points first and LONG_ROWS longer ones at most. Every lang value is learned.
Scoring covers every row and whole texts.

Defined cases: null text or no letter: `und`, score 0; no learnable row at all: `und`, score 0 for
all; null ids are held out (never learned from); one language only: it is always predicted; ties go
to the language that sorts first; repeated rows get the same answer; other columns are ignored.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.llm import kernel as K

ORDER, BITS = 4, 16
SPACE = 1 << BITS
PER_LANG, SAMPLE, LEAST_ROWS, SAMPLE_CHARS, LONG_ROWS = 300, 4000, 8, 20_000, 4
LANDMARKS, RIDGE, SHARPNESS = 128, 1e-2, 4.0
CLEAR, ENOUGH = -0.25, 100
SLICE, TOGETHER = 1 << 20, 16
_LETTER = np.full(256, 0x20, np.uint8)
_LETTER[97:123] = np.arange(97, 123)
_LETTER[128:] = np.arange(128, 256)


def letters(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Letters and single spaces only; rows stay apart."""
    x = _LETTER[buf]
    keep = np.ones(len(x), bool)
    keep[1:] = (x[1:] != 0x20) | (x[:-1] != 0x20)
    inner = off[(off > 0) & (off < len(x))]
    keep[inner] = True
    total = np.zeros(len(x) + 1, np.int64)
    np.cumsum(keep, out=total[1:])
    return x[keep], total[off]


def cells(x: np.ndarray, order: int = ORDER) -> list[np.ndarray]:
    """Cell of the n-gram that starts at each byte, for n = 1..order (shorter arrays for longer n-grams)."""
    out, code = [], np.zeros(len(x), np.uint32)
    for n in range(1, order + 1):
        code = (code[:len(x) - n + 1] << np.uint32(8)) | x[n - 1:].astype(np.uint32)
        out.append((((code + np.uint32(n)) * np.uint32(2654435761) ^ (code >> np.uint32(15)) * np.uint32(2246822519)) >> np.uint32(32 - BITS)).astype(np.int32))
    return out


def presence(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct cells of each row, one row after another, and the n + 1 cuts."""
    x, at = letters(buf, off)
    grams = cells(x)
    table, parts, cut = np.empty(SPACE, np.int32), [], [0]
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        own = np.concatenate([g[a:max(a, b - n)] for n, g in enumerate(grams)])
        rank = np.arange(len(own), dtype=np.int32)
        table[own] = rank
        own = own[table[own] == rank]
        parts.append(own)
        cut.append(cut[-1] + len(own))
    return np.concatenate(parts) if parts else np.zeros(0, np.int32), np.array(cut, np.int64)


class Model:
    """Languages and the SPACE x languages matrix of the fitted regressions."""

    def __init__(self, langs: list[str], weights: np.ndarray):
        self.langs = langs
        # A few languages together, so that memory does not grow with their number.
        self.weights = [np.ascontiguousarray(weights[:, k:k + TOGETHER]) for k in range(0, len(langs), TOGETHER)]

    def decide(self, cell: np.ndarray, cut: np.ndarray) -> np.ndarray:
        """Regression values, a row for each text: 1 is yes, -1 is no."""
        n = np.diff(cut)
        out = np.zeros((len(n), len(self.langs)), np.float32)
        full = np.flatnonzero(n > 0)
        if len(full):
            for k, w in enumerate(self.weights):
                out[full, k * TOGETHER:(k + 1) * TOGETHER] = np.add.reduceat(w[cell], cut[:-1][full], axis=0)
        return out / np.sqrt(np.maximum(n, 1))[:, None] - 1


def fit(texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Model:
    """Fit on labelled texts; the first texts of each language are its landmarks."""
    names = sorted(set(langs))
    if not names:
        return Model([], np.zeros((SPACE, 0), np.float32))
    label = np.array([names.index(x) for x in langs])
    cell, cut = presence(*K.text_view(pc.utf8_lower(pa.array(texts, pa.string()))))
    each = max(1, landmarks // len(names))
    chosen = np.concatenate([np.flatnonzero(label == k)[:each] for k in range(len(names))])
    norm = 1 / np.sqrt(np.maximum(np.diff(cut), 1))
    z = np.zeros((SPACE, len(chosen)), np.float32)
    for k, i in enumerate(chosen):
        z[cell[cut[i]:cut[i + 1]], k] = norm[i]
    k_nm = np.stack([z[cell[cut[i]:cut[i + 1]]].sum(axis=0) * norm[i] for i in range(len(texts))]).astype(np.float64)
    value, vector = np.linalg.eigh(k_nm[chosen])
    white = vector * (1 / np.sqrt(np.maximum(value, 1e-8))) * (value > 1e-8) @ vector.T
    phi = k_nm @ white
    target = np.where(label[:, None] == np.arange(len(names)), 2.0, 0.0)
    penalty = ridge * len(texts) / max(1, len(chosen)) * np.eye(phi.shape[1])
    w = np.linalg.solve(phi.T @ phi + penalty, phi.T @ target)
    return Model(names, (z @ (white @ w)).astype(np.float32))


def held_out() -> Column:
    """Documents that are never learned from: crc32 of the id's digits is 0 modulo 5, or the id is null."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0, F.lit(True))


def sample(docs: DataFrame, per_lang: int = PER_LANG, total: int = SAMPLE, chars: int = SAMPLE_CHARS) -> list:
    """Labelled rows (text, lang) to learn from: the smallest id hashes of every language, long texts last."""
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).where(~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    rows = rows.withColumn("_long", F.char_length("text") > chars)
    counts = rows.groupBy("lang").agg(F.count(F.when(~F.col("_long"), 1)).alias("short"), F.count("*").alias("n")).orderBy("lang").collect()
    if not counts:
        return []
    each = max(LEAST_ROWS, min(per_lang, total // len(counts)))
    # A language's share is thinned by hash first, so that only about 4 * each of its rows are ranked.
    thin = lambda n: min(1.0, (4.0 * each + 64.0) / n) if n else 0.0
    few = lambda r: thin(max(1, (r["n"] - r["short"]) * each / (8 * LONG_ROWS))) if r["short"] < each else 0.0
    share = F.from_json(F.lit(json.dumps({r["lang"]: [thin(r["short"]), few(r)] for r in counts})), "map<string, array<double>>")
    key = F.xxhash64(F.col("doc_id"))
    pick = F.coalesce(share[F.col("lang")][F.col("_long").cast("int")], F.lit(-1.0))
    kept = rows.where((key.cast("double") / 2.0**64 + 0.5) < pick)
    order = Window.partitionBy("lang").orderBy("_long", key, "doc_id", F.xxhash64("text"), "text")
    long_ = Window.partitionBy("lang", "_long").orderBy(key, "doc_id", F.xxhash64("text"), "text")
    ranked = kept.withColumn("_rank", F.row_number().over(order)).withColumn("_at", F.row_number().over(long_))
    return ranked.where((F.col("_rank") <= each) & (~F.col("_long") | (F.col("_at") <= LONG_ROWS))).orderBy("lang", "_rank").select("text", "lang").collect()


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        names = np.array([*model.langs, "und"], dtype=object)
        for batch in batches:
            text = batch.column("text")
            text = pc.fill_null(text.cast(pa.string()) if pa.types.is_null(text.type) else text, "")
            known = np.asarray(pc.match_substring_regex(text, r"\pL").to_numpy(zero_copy_only=False)) & bool(model.langs)
            buf, off = K.text_view(pc.utf8_lower(text))
            best, score, clear = np.full(len(batch), len(model.langs)), np.zeros(len(batch)), np.zeros(len(batch), bool)
            for i, j in K.slices(off, SLICE) if model.langs else ():
                cell, cut = presence(buf[off[i]:off[j]], off[i:j + 1] - off[i])
                f = model.decide(cell, cut)
                e = np.exp(SHARPNESS * (f - f.max(axis=1, keepdims=True)))
                best[i:j] = f.argmax(axis=1)
                score[i:j] = (e / e.sum(axis=1, keepdims=True)).max(axis=1)
                clear[i:j] = (f.max(axis=1) >= CLEAR) | (np.diff(cut) < ENOUGH)
            best[~known], score[~known], clear[~known] = len(model.langs), 0, False
            keep = [k for k in batch.schema.names if k != "text"]
            yield pa.RecordBatch.from_pydict({k: batch.column(k) for k in keep} | {"lang_pred": pa.array(names[best], pa.string()), "score": pa.array(score, pa.float64()), "clear": pa.array(clear)})

    return run


def train(docs: DataFrame) -> Model:
    rows = sample(docs)
    return fit([r.text for r in rows], [r.lang for r in rows])


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """Rows doc_id, held_out, lang_pred, score, clear (whether a language is clear); one for each row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    base = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"))
    return base.mapInArrow(_score(shared), "doc_id bigint, held_out boolean, lang_pred string, score double, clear boolean")


def identify(docs: DataFrame) -> DataFrame:
    """Train on the table's own labelled rows that are not held out, then predict every row."""
    return predict(docs, train(docs))


def known(docs: DataFrame, model: Model) -> DataFrame:
    """The documents of a clear language, with all their columns; those without a letter go too."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    score = _score(shared)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column(batch.schema.get_field_index("text"))
            found = next(score(iter([pa.RecordBatch.from_arrays([text], ["text"])])))
            yield batch.filter(found.column("clear"))

    return docs.mapInArrow(run, docs.schema)
