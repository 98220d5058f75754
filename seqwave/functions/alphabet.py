"""Alphabets: small ordered letter sets, and the folding of text onto them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Alphabet:
    """Letters in order; ``other`` is the letter that stands for everything else (it must be total)."""

    letters: str
    other: str | None = None

    def __len__(self) -> int:
        return len(self.letters)

    def fold(self, text: Column) -> Column:
        """Text over this alphabet: folding maps each character to one, so edit distances never grow."""
        if self.other is None:
            return text
        inside = "".join("\\" + c if c in r"\]^-" else c for c in self.letters)
        return F.regexp_replace(text, f"(?s)[^{inside}]", self.other)

    def fold_str(self, text: str) -> str:
        if self.other is None:
            return text
        return "".join(c if c in self.letters else self.other for c in text)

    @staticmethod
    def infer(df: DataFrame, column: str, most: int = 64) -> Alphabet:
        """The letters of a column, if there are at most ``most``."""
        rows = df.select(F.explode(F.split(column, "")).alias("c")).where("c <> ''").distinct().limit(most + 1).collect()
        if len(rows) > most:
            raise ValueError(f"more than {most} letters; fold the text first")
        return Alphabet("".join(sorted(r["c"] for r in rows)))


DNA5 = Alphabet("ACGNT", "N")
TEXT28 = Alphabet("#" + " " + "abcdefghijklmnopqrstuvwxyz", "#")
EVENTS = Alphabet("ceps" + "v")
PRIORITY = Alphabet("12345")
FLAGS = Alphabet("ACGTXY")
SEGMENTS = Alphabet("ABFHM")
QUARTILES = Alphabet("abcd")
