"""The short way in: index a table of sequences, search it, rank and explain the answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ranked_align import stats
from ranked_align.index import build
from ranked_align.operators import full_dp, report, word_seed
from ranked_align.scoring import ScoringScheme
from ranked_align.search import online, shardlocal
from ranked_align.search.engine import Query
from ranked_align.session import ship


class Corpus:
    """Sequences (seq_id, seq) under one scoring scheme, with an index built on first use or read from a path."""

    def __init__(self, spark: SparkSession, sequences: DataFrame, scheme: ScoringScheme, index: DataFrame | None = None):
        ship(spark)
        self.sequences, self.scheme, self._index = sequences, scheme, index

    @property
    def index(self) -> DataFrame:
        if self._index is None:
            self._index = build.by_sequence(self.sequences, self.scheme.alphabet)
        return self._index

    def save(self, path: str) -> Corpus:
        spark = self.sequences.sparkSession
        build.write(self.index, path)
        return Corpus(spark, self.sequences, self.scheme, build.read(spark, path))

    def queries(self, texts: list[str], min_score: int | None = None, e: float | None = None, model: stats.ChanceModel | None = None, n: int | None = None) -> list[Query]:
        """Queries with one threshold, or with one for each from an E value over n corpus symbols."""
        if (min_score is None) == (e is None):
            raise ValueError("give min_score or e")
        out = []
        for k, text in enumerate(texts):
            codes = self.scheme.alphabet.codes(text)
            if not len(codes):
                raise ValueError("empty query")
            out.append(Query(k, codes, min_score if min_score is not None else model.min_score(e, len(codes), n)))
        return out

    def search(self, queries: list[Query], top_k: int | None = None) -> DataFrame:
        return report.rank(shardlocal.ranked_search(self.index, queries, self.scheme, top_k))

    def iterate(self, queries: list[Query], k: int | None = None):
        return online.iterate(self.index, queries, self.scheme, k)

    def full_dp(self, queries: list[Query]) -> DataFrame:
        return full_dp.score(self.sequences, queries, self.scheme)

    def word_seed(self, queries: list[Query], w: int = 4, **options) -> DataFrame:
        return word_seed.search(self.sequences, queries, self.scheme, w, **options)

    def explain(self, hits: DataFrame, queries: list[Query]) -> DataFrame:
        return full_dp.align(hits, self.sequences, queries, self.scheme)
