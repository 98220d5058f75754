"""Costs of many searches in one pass over the letters: boxes, bounds and kept cells of whole blocks in arrays.

A parameter sweep asks every capacity, number of coefficients and radius about the same strings.  Piece by piece and box by
box these are far more rows than letters, so nothing of them leaves a task: a block of chunks (with the chunks beside it
that a query can reach) makes its boxes, adds the least bounds of all pieces up for each of its cells, and gives out the
closest cells, or how many cells stay and the runs of pages they meet.  The bounds, the cells and their order are those of
``range_search.candidate_cells`` and ``knn.seed_cells``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet
from seqwave.operators.range_search import PAGE
from seqwave.plans.pieces import Query, pieces_of

#: Chunks of a block.
BLOCK = 8


@dataclass(frozen=True)
class Spec:
    """One search of a sweep: its queries (with radii, or with none to rank cells), box capacity, coefficients, resolutions."""

    no: int
    queries: list[Query]
    capacity: int
    coefs: int
    min_exp: int
    levels: int


def blocks(chunks: DataFrame, chunk_len: int, specs: list[Spec]) -> DataFrame:
    """seq_id, first, own, base, text, seq_len: the starts ``first`` to ``own`` belong to the block, its text begins at ``base``."""
    shift = [(x.radius or 0) // 2 for s in specs for x in s.queries]
    cap = max(s.capacity for s in specs)
    behind = -(-(max(shift) + 2 * cap) // chunk_len)
    ahead = -(-(max(len(x.q) + (x.radius or 0) // 2 for s in specs for x in s.queries) + 3 * cap) // chunk_len)
    no = F.col("chunk_no")
    to = F.sequence(F.greatest(F.lit(0).cast("long"), F.floor((no - ahead) / BLOCK)), F.floor((no + behind) / BLOCK))
    lent = chunks.select("seq_id", "chunk_no", "body", "seq_len", F.explode(to).alias("block"))
    text = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("chunk_no", "body"))), lambda x: x["body"]), "")
    made = lent.groupBy("seq_id", "block").agg(text.alias("text"), F.min("chunk_no").alias("from_no"), F.max("chunk_no").alias("to_no"), F.max("seq_len").alias("seq_len"))
    made = made.where(F.col("to_no") >= F.col("block") * BLOCK)
    size = BLOCK * chunk_len
    out = made.select("seq_id", (F.col("block") * size).alias("first"), F.least("seq_len", (F.col("block") + 1) * size).alias("own"), (F.col("from_no") * chunk_len).alias("base"), "text", "seq_len")
    return out.repartition(4 * chunks.sparkSession.sparkContext.defaultParallelism, "seq_id", "first")


def _boxes(counts: np.ndarray, w: int, c: int, coefs: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(lowest, highest) of the counts, and of the half differences, of every box: arrays (letter, box)."""
    n = counts.shape[1] - w
    a = (counts[:, w:] - counts[:, :n]).astype(np.int16)
    values = [a] if coefs == 1 else [a, (2 * (counts[:, w // 2 : w // 2 + n] - counts[:, :n]) - a).astype(np.int16)]
    at = np.arange(0, n, c)
    return [(np.minimum.reduceat(v, at, axis=1), np.maximum.reduceat(v, at, axis=1)) for v in values]


def _gap(u: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    over = np.maximum(u - hi, 0).sum(axis=0, dtype=np.int32)
    return np.maximum(over, np.maximum(lo - u, 0).sum(axis=0, dtype=np.int32))


def _least(fd: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """The least of ``fd[lo..hi]`` for every pair of places: from minima of runs of powers of two."""
    size = hi - lo + 1
    out, run, n = np.empty(len(lo), fd.dtype), fd, 1
    while True:
        now = np.flatnonzero((size >= n) & (size < 2 * n))
        if len(now):
            out[now] = np.minimum(run[lo[now]], run[hi[now] - n + 1])
        if 2 * n > size.max():
            return out
        run, n = np.minimum(run[: len(run) - n], run[n:]), 2 * n


class _Block:
    """Bounds of the cells of one block."""

    def __init__(self, letters: str, first: int, own: int, base: int, text: str, seq_len: int):
        codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
        hit = codes[None, :] == np.array([ord(x) for x in letters], np.uint32)[:, None]
        self.counts = np.concatenate([np.zeros((len(letters), 1), np.int32), np.cumsum(hit, axis=1, dtype=np.int32)], axis=1)
        self.first, self.own, self.base, self.n, self.made = first, own, base, seq_len, {}

    def boxes(self, w: int, c: int, coefs: int):
        key = (w, c)
        if key not in self.made or len(self.made[key]) < coefs:
            self.made[key] = _boxes(self.counts, w, c, coefs)
        return self.made[key][:coefs]

    def bounds(self, q: Query, pieces: list, c: int, coefs: int) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of the block's cells and twice their summed bounds."""
        m, n, free = len(q.q), self.n, q.radius is None
        top = (n - m) // c
        cells = np.arange(self.first // c, min(-(-self.own // c) - 1, top) + 1)
        total = np.zeros(len(cells), np.int32)
        if not len(cells):
            return cells, total
        shift, reach, zero = 0 if free else q.radius // 2, c if free else q.radius, self.base // c
        for _, offset, w, u, v in pieces:
            if n < w:
                continue  # shorter than the piece: its bound is zero
            (lo, hi), *rest = self.boxes(w, c, coefs)
            fd = 2 * _gap(u, lo, hi)
            if rest:
                start = self.base + c * np.arange(len(fd))
                edge = (start <= reach) | (np.minimum(start + c - 1, n - w) >= n - w - reach)
                fd = np.where(edge, fd, np.maximum(fd, fd // 2 + _gap(v, *rest[0])))
            last = (n - w) // c
            low = np.maximum(0, np.minimum(cells - (c - 1 - offset + shift) // c, last))
            high = np.minimum(last, cells + (offset + shift + c - 1) // c)
            total += _least(fd, low - zero, high - zero)
        return cells, total


def _prepared(specs: list[Spec], alphabet: Alphabet) -> list[tuple]:
    column = lambda v: np.array(v, np.int16)[:, None]
    cut: dict[tuple, list] = {}
    out = []
    for s in specs:
        own = []
        for x in s.queries:
            key = (x.q, s.min_exp, s.levels)
            if key not in cut:
                cut[key] = [(p.piece_no, p.offset, p.w, column(p.a), column(p.b)) for p in pieces_of(x.q, alphabet, s.min_exp, s.levels)]
            own.append((x, cut[key]))
        out.append((s, own))
    return out


def _each(letters: str, rows):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for seq_id, first, own, base, text, seq_len in zip(*(b.column(x).to_pylist() for x in ("seq_id", "first", "own", "base", "text", "seq_len")), strict=True):
                yield from rows(seq_id, _Block(letters, first, own, base, text, seq_len))

    return run


CLOSE = "spec int, query_id string, seq_id string, cell long, m int, seq_len long, bound double, held long"


def closest_cells(chunks: DataFrame, chunk_len: int, alphabet: Alphabet, specs: list[Spec]) -> DataFrame:
    """spec, query_id, seq_id, cell, m, seq_len, bound of the closest cells of each query, as many as hold its ``k`` windows.

    A block gives out its own closest cells up to those ``k`` windows: what lies behind them cannot be among all blocks'.
    """
    ready = _prepared(specs, alphabet)

    def rows(seq_id: str, block: _Block) -> Iterator[pa.RecordBatch]:
        for s, own in ready:
            out = []
            for x, pieces in own:
                cells, total = block.bounds(x, pieces, s.capacity, s.coefs)
                m, before = len(x.q), 0
                for i in np.argsort(total, kind="stable").tolist():
                    if before >= x.k:
                        break
                    held = min(s.capacity, block.n - m - int(cells[i]) * s.capacity + 1)
                    out.append((s.no, x.query_id, seq_id, int(cells[i]), m, block.n, float(total[i]) / 2, held))
                    before += held
            if out:
                types = (pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*out, strict=True), types, strict=True)], names=[x.split()[0] for x in CLOSE.split(", ")])

    got = blocks(chunks, chunk_len, specs).mapInArrow(_each(alphabet.letters, rows), CLOSE)
    want = chunks.sparkSession.createDataFrame([(s.no, x.query_id, x.k) for s in specs for x in s.queries], "spec int, query_id string, k long")
    w = Window.partitionBy("spec", "query_id").orderBy("bound", "seq_id", "cell")
    best = got.withColumn("before", F.sum("held").over(w) - F.col("held")).join(F.broadcast(want), ["spec", "query_id"])
    return best.where("before < k").select("spec", "query_id", "seq_id", "cell", "m", "seq_len", "bound")


RUNS = "spec int, query_id string, seq_id string, lo long, hi long, cells long"


def kept_runs(chunks: DataFrame, chunk_len: int, alphabet: Alphabet, specs: list[Spec]) -> DataFrame:
    """spec, query_id, seq_id, lo, hi, cells: runs of pages (``hi`` too) that kept cells of a block meet; ``cells``, in one row of a block: how many stay."""
    ready = _prepared(specs, alphabet)

    def rows(seq_id: str, block: _Block) -> Iterator[pa.RecordBatch]:
        for s, own in ready:
            out = []
            for x, pieces in own:
                cells, total = block.bounds(x, pieces, s.capacity, s.coefs)
                kept = cells[total <= 2 * x.radius]
                if not len(kept):
                    continue
                lo = kept * s.capacity
                first, last = lo // PAGE, (np.minimum(block.n, lo + s.capacity - 1 + len(x.q)) - 1) // PAGE
                new = np.flatnonzero(np.concatenate([[True], first[1:] > last[:-1] + 1]))  # both rise
                ends = np.concatenate([new[1:], [len(kept)]]) - 1
                out += [(s.no, x.query_id, seq_id, int(a), int(b), len(kept) if not i else 0) for i, (a, b) in enumerate(zip(first[new], last[ends], strict=True))]
            if out:
                types = (pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*out, strict=True), types, strict=True)], names=[x.split()[0] for x in RUNS.split(", ")])

    return blocks(chunks, chunk_len, specs).mapInArrow(_each(alphabet.letters, rows), RUNS)


def cell_runs(cells: DataFrame, capacity: int) -> DataFrame:
    """The runs of single cells (spec, query_id, seq_id, cell, m, seq_len), which count as no kept ones."""
    lo = F.col("cell") * capacity
    hi = F.least(F.col("seq_len"), lo + capacity - 1 + F.col("m")) - 1
    return cells.select("spec", "query_id", "seq_id", F.floor(lo / PAGE).alias("lo"), F.floor(hi / PAGE).alias("hi"), F.lit(0).cast("long").alias("cells"))


def pages_met(runs: DataFrame) -> DataFrame:
    """spec, read, cells_kept: distinct pages of the runs over all queries, and kept cells."""
    w = Window.partitionBy("spec", "query_id", "seq_id").orderBy("lo", "hi").rowsBetween(Window.unboundedPreceding, -1)
    behind = F.coalesce(F.max("hi").over(w), F.lit(-1).cast("long"))
    new = F.greatest(F.lit(0).cast("long"), F.col("hi") - F.greatest(F.col("lo"), behind + 1) + 1)
    return runs.withColumn("new", new).groupBy("spec").agg(F.sum("new").alias("read"), F.sum("cells").alias("cells_kept"))
