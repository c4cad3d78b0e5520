"""Symbol alphabets: codes of symbols, the end mark, and text folding as DataFrame expressions."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Code of the end mark; it is outside every alphabet, matches nothing and cannot be skipped.
END = 0


@dataclass(frozen=True)
class Alphabet:
    """An ordered set of one-byte symbols: codes 1..size, and `other` = size + 1 for all else.

    mode "drop" removes symbols outside the alphabet, "map" keeps them as `other`, which never matches.
    """

    symbols: str
    mode: str = "drop"

    def __post_init__(self):
        if not self.symbols or len(set(self.symbols)) != len(self.symbols) or any(ord(c) > 127 for c in self.symbols):
            raise ValueError("an alphabet needs distinct ASCII symbols")
        if self.mode not in ("drop", "map"):
            raise ValueError("mode is drop or map")

    @property
    def size(self) -> int:
        return len(self.symbols)

    @property
    def other(self) -> int:
        return self.size + 1

    def table(self) -> np.ndarray:
        """Code of each byte value."""
        out = np.full(256, self.other, np.uint8)
        for k, c in enumerate(self.symbols, 1):
            out[ord(c)] = k
        return out

    def codes(self, text: str) -> np.ndarray:
        out = self.table()[np.frombuffer(text.encode("latin-1", "replace"), np.uint8)]
        return out[out <= self.size] if self.mode == "drop" else out

    def text(self, codes) -> str:
        return "".join(self.symbols[c - 1] if 0 < c <= self.size else "?" for c in codes)

    def _class(self) -> str:
        return "".join("\\" + c if c in r"\]^-[&" else c for c in self.symbols)

    def fold(self, col: Column) -> Column:
        """Text with everything outside the alphabet removed (drop) or replaced by `?` (map)."""
        return F.regexp_replace(col, f"[^{self._class()}]", "" if self.mode == "drop" else "?")

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(k, c) for k, c in enumerate(self.symbols, 1)], "code tinyint, symbol string")

    def encode(self, df: DataFrame, col: str, out: str = "codes") -> DataFrame:
        """df with an ARRAY<INT> of codes of a folded text column, by a literal map; no UDF."""
        pairs = F.create_map(*[F.lit(x) for k, c in enumerate(self.symbols, 1) for x in (c, k)])
        chars = F.filter(F.split(self.fold(F.col(col)), ""), lambda c: c != "")
        return df.withColumn(out, F.transform(chars, lambda c: F.coalesce(pairs[c], F.lit(self.other))))


LETTERS = Alphabet("abcdefghijklmnopqrstuvwxyz")
NUCLEOTIDES = Alphabet("ACGT")
EVENTS = Alphabet("cepsv")
FLAGS = Alphabet("abcdef")
PRIORITIES = Alphabet("12345")
WORDS = Alphabet(" abcdefghijklmnopqrstuvwxyz")
PRINTABLE = Alphabet("".join(map(chr, range(33, 127))))
STEPS = Alphabet("abcdefgh")
