"""Baselines that read everything: automaton scan, exhaustive scans, free-start dynamic programming."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet
from seqwave.functions.editing import myers
from seqwave.operators.index import cumulative
from seqwave.plans.pieces import Query, query_table
from seqwave.sources.adapters import reaching


def _rows(b: pa.RecordBatch) -> Iterator[tuple]:
    yield from zip(*(b.column(x).to_pylist() for x in ("seq_id", "chunk_no", "start", "body", "halo", "seq_len")), strict=True)


def check_cover(text: str, own: int, m: int, rest: int) -> None:
    """A text whose first ``own`` letters start windows of ``m`` must hold them whole; ``rest``: letters up to the string's end."""
    if len(text) < min(own + m - 1, rest):
        raise ValueError(f"chunks need a halo of {m - 1} letters for this query")


def automaton_ends(q: str, r: int, text: str) -> Iterator[tuple[int, int]]:
    """(end, distance) of every position where the automaton of ``q`` with up to ``r`` edits accepts.

    State sets are bit masks, one for each number of edits; each letter moves all of them at once.
    """
    m, masks = len(q), {}
    for i, c in enumerate(q):
        masks[c] = masks.get(c, 0) | 1 << i
    accept = 1 << m - 1
    rows = [(1 << k) - 1 for k in range(r + 1)]
    for e, c in enumerate(text, 1):
        eq = masks.get(c, 0)
        before = rows[0]
        rows[0] = (before << 1 | 1) & eq
        for k in range(1, r + 1):
            old = rows[k]
            rows[k] = (old << 1 | 1) & eq | before | before << 1 | rows[k - 1] << 1 | (1 << k) - 1
            before = old
        for k in range(r + 1):
            if rows[k] & accept:
                yield e, k
                break


def dp_ends(q: str, r: int, text: str) -> Iterator[tuple[int, int]]:
    for e, d in enumerate(myers(q, text, free_start=True)):
        if e and d <= r:
            yield e, d


def _scanner(queries: list[Query], ends):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for seq_id, chunk_no, start, body, halo, seq_len in _rows(b):
                out = []
                for x in queries:
                    lap = len(x.q) + x.radius
                    if start + len(body) < seq_len and len(halo) < min(lap, seq_len - start - len(body)):
                        raise ValueError(f"chunks need a halo of {lap} letters for this query")
                    # ends in the overlap belong to the earlier chunk
                    for e, d in ends(x.q, x.radius, (body + halo)[: len(body) + lap]):
                        if e > lap or not chunk_no:
                            out.append((x.query_id, seq_id, start + e, d))
                cols = list(zip(*out, strict=True)) or [(), (), (), ()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.string(), pa.int64(), pa.int32()), strict=True)], names=["query_id", "seq_id", "end_pos", "distance"])

    return run


SCAN = "query_id string, seq_id string, end_pos long, distance int"


def whole_rows(chunks: DataFrame, queries: list[Query], mode: str = "window") -> DataFrame:
    """The chunks with a halo that holds every answer that starts in them, spread over the cores."""
    most = max((len(x.q) + (0 if mode == "window" else max(0, x.radius or 0)) for x in queries), default=1)
    wide = reaching(chunks, most)
    n = wide.sparkSession.sparkContext.defaultParallelism
    return wide.repartition(n, "seq_id", "chunk_no") if mode == "all" else wide


def nfa_scan(chunks: DataFrame, queries: list[Query]) -> DataFrame:
    """query_id, seq_id, end_pos (exclusive), distance: ends of answers of any length."""
    return whole_rows(chunks, queries, "all").mapInArrow(_scanner(queries, automaton_ends), SCAN)


def dp_scan(chunks: DataFrame, queries: list[Query]) -> DataFrame:
    """The same by free-start dynamic programming, bit-parallel."""
    return whole_rows(chunks, queries, "all").mapInArrow(_scanner(queries, dp_ends), SCAN)


def nfa_knn(chunks: DataFrame, query: Query, first: int = 4) -> tuple[DataFrame, int]:
    """The ``k`` closest ends by automaton scans with a doubling radius; also the number of scans."""
    r, rounds = first, 1
    while True:
        found = nfa_scan(chunks, [Query(query.query_id, query.q, r, query.k)])
        if r >= len(query.q) or found.count() >= query.k:
            w = Window.partitionBy("query_id").orderBy("distance", "seq_id", "end_pos")
            return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= query.k), rounds
        r, rounds = min(2 * r, len(query.q)), rounds + 1


def scan_range(chunks: DataFrame, queries: list[Query], mode: str = "window") -> DataFrame:
    """Every start (and length) tested by bounded edit distance: the ground truth, for queries of any length."""
    q = F.broadcast(query_table(chunks.sparkSession, queries).select("query_id", "q", "m", "radius"))
    at = whole_rows(chunks, queries, mode).select("seq_id", F.col("start").alias("lo"), F.length("body").alias("own"), F.concat("body", "halo").alias("t"), "seq_len").crossJoin(q)
    lengths = F.array(F.col("m")) if mode == "window" else F.sequence(F.greatest(F.lit(1), F.col("m") - F.col("radius")), F.col("m") + F.col("radius"))
    starts = F.when(F.col("own") > 0, F.sequence(F.lit(0), F.col("own") - 1)).otherwise(F.array().cast("array<int>"))
    tried = at.select("query_id", "seq_id", "lo", "q", "radius", "t", F.explode(starts).alias("i"), lengths.alias("lengths"))
    far = lambda n: F.call_function("levenshtein", F.substring("t", F.col("i") + 1, n), F.col("q"), F.col("radius"))
    fits = F.filter("lengths", lambda n: F.col("i") + n <= F.length("t"))
    found = F.filter(F.transform(fits, lambda n: F.struct(n.alias("n"), far(n).alias("d"))), lambda x: x["d"] >= 0)
    return tried.select("query_id", "seq_id", (F.col("lo") + F.col("i")).cast("long").alias("start"), F.explode_outer(found).alias("x")).where("x is not null").select(
        "query_id", "seq_id", "start", F.col("x.n").cast("int").alias("len"), F.col("x.d").cast("int").alias("distance")
    )


def scan_knn(chunks: DataFrame, queries: list[Query]) -> DataFrame:
    """The k closest windows of the query's length, all tested: the ground truth."""
    return least_k(scan_range(chunks, [Query(x.query_id, x.q, len(x.q), x.k) for x in queries]), queries, ["distance", "seq_id", "start", "len"])


def least_k(found: DataFrame, queries: list[Query], order: list[str], parts: int = 64) -> DataFrame:
    """The ``k`` least rows of each query, with their ``rank``.

    Every part of a query's rows is first cut to the largest k, a literal, so Spark keeps no more rows of a part and
    no query's rows meet in one task before that.
    """
    most = max((x.k for x in queries), default=0)
    k = F.broadcast(query_table(found.sparkSession, queries).select("query_id", "k"))
    dealt = found.withColumn("__part", F.pmod(F.xxhash64(*order), F.lit(parts)))
    cut = dealt.withColumn("rank", F.row_number().over(Window.partitionBy("query_id", "__part").orderBy(*order))).where(F.col("rank") <= most)
    last = cut.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(*order))).where(F.col("rank") <= most)
    return last.join(k, "query_id").where("rank <= k").drop("k", "__part")


def _point_filter(queries: list[Query], letters: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for seq_id, _, start, body, halo, seq_len in _rows(b):
                text = body + halo
                c = cumulative(text, letters)
                for x in queries:
                    m = len(x.q)
                    check_cover(text, len(body), m, seq_len - start)
                    n = min(len(body), seq_len - start - m + 1)
                    if n <= 0:
                        continue
                    u = np.array([x.q.count(z) for z in letters])
                    gap = u[None, :] - (c[m : m + n] - c[:n])
                    at = np.flatnonzero(np.maximum(np.maximum(gap, 0).sum(1), np.maximum(-gap, 0).sum(1)) <= x.radius)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([x.query_id] * len(at), pa.string()), pa.array([seq_id] * len(at), pa.string()), pa.array(start + at), pa.array([text[i : i + m] for i in at.tolist()], pa.string())],
                        names=["query_id", "seq_id", "start", "t"],
                    )

    return run


def fd1_scan(chunks: DataFrame, queries: list[Query], alphabet: Alphabet) -> DataFrame:
    """Windows filtered by their own count distance (boxes of one window), then verified."""
    kept = whole_rows(chunks, queries).mapInArrow(_point_filter(queries, alphabet.letters), "query_id string, seq_id string, start long, t string")
    q = F.broadcast(query_table(chunks.sparkSession, queries).select("query_id", "q", "m", "radius"))
    far = F.call_function("levenshtein", F.col("t"), F.col("q"), F.col("radius"))
    return kept.join(q, "query_id").withColumn("distance", far).where("distance >= 0").select("query_id", "seq_id", "start", F.col("m").alias("len"), "distance")
