"""Queries and their pieces: resolution-length parts with their count vectors."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from seqwave.functions.alphabet import Alphabet

QUERIES_MOST = 10_000


@dataclass(frozen=True)
class Query:
    """A query string with a radius (range search) or a number of neighbours."""

    query_id: str
    q: str
    radius: int | None = None
    k: int | None = None

    @staticmethod
    def at_rate(query_id: str, q: str, error_rate: float) -> Query:
        return Query(query_id, q, int(error_rate * len(q)))


@dataclass(frozen=True)
class Piece:
    piece_no: int
    offset: int
    w: int
    a: list[int] = field(hash=False)
    b: list[int] = field(hash=False)


def partition_query(m: int, min_exp: int, levels: int) -> list[tuple[int, int]]:
    """(offset, length) of the pieces, in order: the longest resolution length that fits is peeled off
    the end again and again; a rest shorter than the smallest resolution stays at the end, unused."""
    least = 1 << min_exp
    used = m - m % least
    out = []
    while used:
        w = 1 << min(min_exp + levels - 1, used.bit_length() - 1)
        used -= w
        out.append((used, w))
    return out[::-1]


def counts(text: str, alphabet: Alphabet) -> list[int]:
    return [text.count(c) for c in alphabet.letters]


def pieces_of(q: str, alphabet: Alphabet, min_exp: int, levels: int, only: int | None = None) -> list[Piece]:
    """Pieces with vectors; ``only``: a single row's window length is used (its multiples)."""
    out = []
    for no, (offset, w) in enumerate(partition_query(len(q), min_exp, levels)):
        left, right = counts(q[offset : offset + w // 2], alphabet), counts(q[offset + w // 2 : offset + w], alphabet)
        out.append(Piece(no, offset, w, [x + y for x, y in zip(left, right, strict=True)], [x - y for x, y in zip(left, right, strict=True)]))
    return out


PIECE = "query_id string, piece_no int, n_pieces int, offset int, w int, m int, radius int, a array<int>, b array<int>"
#: Letters of all queries of a batch together: their texts are sent to every task.
LETTERS_MOST = 64 << 20


def piece_rows(queries: list[Query], alphabet: Alphabet, min_exp: int, levels: int) -> list[dict]:
    """One row per piece (the columns of ``PIECE``); the number of queries is checked."""
    if len(queries) > QUERIES_MOST:
        raise ValueError(f"more than {QUERIES_MOST} queries in one batch")
    out = []
    for x in queries:
        parts = pieces_of(x.q, alphabet, min_exp, levels)
        out += [
            {"query_id": x.query_id, "piece_no": p.piece_no, "n_pieces": len(parts), "offset": p.offset, "w": p.w, "m": len(x.q), "radius": -1 if x.radius is None else x.radius, "a": p.a, "b": p.b}
            for p in parts
        ]
    return out


def pieces_table(spark: SparkSession, queries: list[Query], alphabet: Alphabet, min_exp: int, levels: int) -> DataFrame:
    """The pieces as a table; for broadcasting."""
    return spark.createDataFrame([tuple(r.values()) for r in piece_rows(queries, alphabet, min_exp, levels)], PIECE)


def query_table(spark: SparkSession, queries: list[Query]) -> DataFrame:
    if sum(len(x.q) for x in queries) > LETTERS_MOST:
        raise ValueError(f"more than {LETTERS_MOST} letters of queries in one batch")
    rows = [(x.query_id, x.q, len(x.q), -1 if x.radius is None else x.radius, x.k) for x in queries]
    return spark.createDataFrame(rows, "query_id string, q string, m int, radius int, k int")


def collect_queries(df: DataFrame) -> list[Query]:
    """Queries of a table (query_id, q, radius and/or k), with a checked bound."""
    rows = df.limit(QUERIES_MOST + 1).collect()
    if len(rows) > QUERIES_MOST:
        raise ValueError(f"more than {QUERIES_MOST} queries in one batch")
    have = set(df.columns)
    return [Query(str(r["query_id"]), r["q"], r["radius"] if "radius" in have else None, r["k"] if "k" in have else None) for r in rows]
