"""Table functions of one text: its matches of a query, and its windows."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from seqwave.functions.editing import myers


@udtf(returnType="start: bigint, len: int, distance: int")
class MatchesIn:
    """Substrings of a text within ``r`` edits of a query, of any length but none."""

    def eval(self, text: str, q: str, r: int):
        if text is None or q is None or r is None:
            return
        m = len(q)
        ends = myers(q, text, free_start=True)
        for i in range(len(text)):
            fit = [n for n in range(max(1, m - r), m + r + 1) if i + n <= len(text) and ends[i + n] <= r]
            if fit:
                d = myers(q, text[i : i + fit[-1]])
                for n in fit:
                    if d[n] <= r:
                        yield i, n, d[n]


@udtf(returnType="start: bigint, piece: string")
class WindowsOf:
    """All windows of ``w`` letters of a text."""

    def eval(self, text: str, w: int):
        if text is None or w is None or w < 1:
            return
        for i in range(len(text) - w + 1):
            yield i, text[i : i + w]


def register_tables(spark: SparkSession) -> None:
    """``matches_in(text, q, r)`` and ``windows_of(text, w)`` for SQL."""
    spark.udtf.register("matches_in", MatchesIn)
    spark.udtf.register("windows_of", WindowsOf)
