"""Range searches over wide alphabets where the letters are read: boxes, bounds, kept cells and answers of a strip of chunks.

With dozens of letters a box's corners take several times the letters that it stands for, and a short piece meets far more
boxes than there are answers.  So neither is ever a row: a task lays the boxes of many chunks side by side in arrays, takes
every piece's bound to all of them, adds the least bounds up for each cell, and gives out page counts or verified answers.
Boxes, bounds and cells are those of ``range_search.candidate_cells`` with one coefficient and answers as long as the query.

A chunk answers for the cells of its own length that begin ``left`` boxes behind its start (the first chunk of a string
from its start on), so that the halo is all that it needs of the chunks beside it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqwave.functions.editing import myers
from seqwave.operators import range_search as rs
from seqwave.operators.index import BoxIndex
from seqwave.plans.pieces import QUERIES_MOST, Query, pieces_of
from seqwave.sources.adapters import reaching

#: Boxes that are laid side by side.
STRIP = 8192


@dataclass(frozen=True)
class _Ask:
    """A query of one search; ``way``: which of the query text's ways to add bounds up is its own."""

    spec: int
    query_id: str
    radius: int
    way: int


@dataclass(frozen=True)
class _Text:
    """A query text with its pieces (w, counts) and, for each way, the first and last box from a cell's own for every piece."""

    q: str
    pieces: list[tuple[int, np.ndarray]]
    ways: list[tuple[tuple[int, int], ...]]
    asks: list[_Ask]


class _Plan:
    """What the searches ask, each query text once, and how far beside a cell its boxes lie."""

    def __init__(self, index: BoxIndex, searches: list[list[Query]]):
        if any(len(queries) > QUERIES_MOST for queries in searches):
            raise ValueError(f"more than {QUERIES_MOST} queries in one batch")
        c = self.c = index.capacity
        self.letters, self.ws = index.alphabet.letters, set()
        by_text: dict[str, list[tuple[int, Query]]] = {}
        for no, queries in enumerate(searches):
            for x in queries:
                by_text.setdefault(x.q, []).append((no, x))
        self.texts, self.left, self.right = [], 0, 0
        for q, own in sorted(by_text.items()):
            pieces = pieces_of(q, index.alphabet, index.min_exp, index.levels)
            ways, asks = [], []
            for no, x in own:
                far = x.radius // 2  # as many inserts as deletes
                way = tuple((-((c - 1 - p.offset + far) // c), (p.offset + far + c - 1) // c) for p in pieces)
                if way not in ways:
                    ways.append(way)
                asks.append(_Ask(no, x.query_id, x.radius, ways.index(way)))
            self.ws |= {p.w for p in pieces}
            self.left = max(self.left, *(-lo for way in ways for lo, _ in way))
            self.right = max(self.right, *(hi for way in ways for _, hi in way))
            self.texts.append(_Text(q, [(p.w, np.array(p.a)) for p in pieces], ways, asks))
        self.least, self.most = min(len(x.q) for x in self.texts), max(len(x.q) for x in self.texts)
        #: Letters that a chunk's last cell needs behind the chunk: its boxes' windows, and its text.
        self.halo = (self.left + 1) * c + max(self.right * c + max(self.ws), self.most)


def _kind(w: int):
    return np.int8 if w < 128 else np.int16 if w < 1 << 14 else np.int32


class _Strip:
    """The chunks (seq_id, start, body, halo, seq_len) of a strip, their boxes and their cells."""

    def __init__(self, plan: _Plan, rows: list[tuple]):
        c = plan.c
        self.plan, self.rows = plan, rows
        self.texts = [body + halo for _, _, body, halo, _ in rows]
        size = [-(-len(t) // c) * c for t in self.texts]
        at = np.concatenate([[0], np.cumsum(size)])
        codes = np.zeros(at[-1], np.uint32)
        for t, i in zip(self.texts, at.tolist(), strict=False):
            codes[i : i + len(t)] = np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32)
        if codes.max(initial=0) < 256:
            codes = codes.astype(np.uint8)
        least = min(plan.ws)
        # of each column: its chunk, its cell's start, the letters from there to the string's end (-1: not for this chunk to answer)
        whole, source = [], {w: [] for w in plan.ws}
        pages = 0
        first_page, shared = [], []
        for no, ((_, start, body, _, n), t) in enumerate(zip(rows, self.texts, strict=True)):
            ended = start + len(t) >= n
            boxes = {w: -(-(len(t) - w + 1) // c) if ended else (len(t) - w + 1) // c for w in plan.ws}
            cells = np.arange(-plan.left, max(0, boxes[least]) + plan.right)
            for w in plan.ws:
                source[w].append(at[no] // c + np.clip(cells, 0, max(0, boxes[w] - 1)))
            begin, end = start + plan.left * c if start else 0, n if start + len(body) >= n else start + len(body) + plan.left * c
            place = start + cells * c
            own = (cells >= 0) & (place >= begin) & (place < end)
            whole.append((np.full(len(cells), no), place, np.where(own, n - place, -1)))
            # pages that another chunk's cells can meet too
            low, high = start // rs.PAGE, max(start, min(n, start + len(t)) - 1) // rs.PAGE
            page = np.arange(low, high + 1)
            shared.append(((start > 0) & (page <= (start + plan.left * c + plan.most) // rs.PAGE)) | ((start + len(body) < n) & (page >= (start + len(body)) // rs.PAGE)))
            first_page.append(pages - low)
            pages += len(page)
        self.row, self.place, self.rest = (np.concatenate(x) for x in zip(*whole, strict=True))
        self.first_page, self.shared = np.array(first_page), np.concatenate(shared)
        self.page_row = np.repeat(np.arange(len(rows)), [len(x) for x in shared])
        self.corners = {w: self._corners(codes, at, w, np.concatenate(source[w])) for w in plan.ws}
        self.tables: dict[tuple, np.ndarray | None] = {}

    def _corners(self, codes: np.ndarray, at: np.ndarray, w: int, source: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(lowest, highest) of the counts of each column's box: arrays (letter, column)."""
        kind, c = _kind(w), self.plan.c
        out = []
        beyond = np.ones(len(codes), bool)  # where no window starts
        for t, i in zip(self.texts, at.tolist(), strict=False):
            beyond[i : i + max(0, len(t) - w + 1)] = False
        running = np.uint8 if kind is np.int8 else np.uint32  # sums may run over: differences are right
        sums = np.zeros(len(codes) + w, running)
        for x in self.plan.letters:
            np.cumsum(codes == ord(x), dtype=running, out=sums[1 : len(codes) + 1])
            sums[len(codes) + 1 :] = sums[len(codes)]
            a = (sums[w:] - sums[: len(codes)]).astype(kind)
            low = np.where(beyond, np.array(w, kind), a).reshape(-1, c).min(axis=1)
            a[beyond] = 0
            out.append((low[source], a.reshape(-1, c).max(axis=1)[source]))
        lo, hi = (np.stack(x) for x in zip(*out, strict=True))
        return lo, hi

    def _side(self, w: int, i: int, u: int, over: bool) -> np.ndarray | None:
        """How far ``u`` lies above the boxes' high corner (or under the low one) in one letter; None: nowhere."""
        key = (w, i, u, over)
        if key not in self.tables:
            lo, hi = self.corners[w]
            gap = np.maximum(_kind(w)(u) - hi[i], 0) if over else np.maximum(lo[i] - _kind(w)(u), 0)
            self.tables[key] = gap if gap.any() else None
        return self.tables[key]

    def _gap(self, w: int, counts: np.ndarray) -> np.ndarray:
        """Bound of a piece to each column's box; sums of either side are at most ``w``."""
        sides = []
        for over in (True, False):
            total = np.zeros(len(self.row), _kind(w))
            for i, u in enumerate(counts.tolist()):
                part = self._side(w, i, u, over)
                if part is not None:
                    total += part
            sides.append(total)
        return np.maximum(*sides, out=sides[0])

    def kept(self) -> Iterator[tuple[_Text, _Ask, np.ndarray]]:
        """The columns of each query's kept cells."""
        left, right = self.plan.left, self.plan.right
        n, top = len(self.row), int(self.rest.max(initial=-1))
        for x in self.plan.texts:
            m = len(x.q)
            if m > top:
                continue
            totals = [np.zeros(n - left - right, np.int16 if m < 1 << 15 else np.int32) for _ in x.ways]
            for no, (w, counts) in enumerate(x.pieces):
                fd = self._gap(w, counts)
                for way, total in zip(x.ways, totals, strict=True):
                    lo, hi = way[no]
                    best = fd[left + lo : n - right + lo]
                    for far in range(lo + 1, hi + 1):
                        best = np.minimum(best, fd[left + far : n - right + far])
                    total += best
            for ask in x.asks:
                at = left + np.flatnonzero(totals[ask.way] <= ask.radius)
                at = at[self.rest[at] >= m]
                if len(at):
                    yield x, ask, at

    def pages(self, m: int, at: np.ndarray) -> np.ndarray:
        """Which of the strip's pages the cells in columns ``at`` meet."""
        place, base = self.place[at], self.first_page[self.row[at]]
        first = base + place // rs.PAGE
        last = base + (place + np.minimum(self.rest[at], self.plan.c - 1 + m) - 1) // rs.PAGE
        hit = np.zeros(len(self.shared), bool)
        for far in range(int((last - first).max()) + 1):
            page = first + far
            hit[page[page <= last]] = True
        return hit


def _strips(plan: _Plan, batches: Iterator[pa.RecordBatch]) -> Iterator[_Strip]:
    """Chunks that can hold an answer, until their boxes fill a strip."""
    rows, boxes = [], 0
    for b in batches:
        for i in range(0, b.num_rows, 64):  # a batch's texts are not held twice
            part = b.slice(i, 64)
            for row in zip(*(part.column(x).to_pylist() for x in ("seq_id", "start", "body", "halo", "seq_len")), strict=True):
                if row[4] < plan.least:
                    continue
                rows.append(row)
                boxes += -(-(len(row[2]) + len(row[3])) // plan.c)
                if boxes >= STRIP:
                    yield _Strip(plan, rows)
                    rows, boxes = [], 0
    if rows:
        yield _Strip(plan, rows)


def _chunks(index: BoxIndex, plan: _Plan) -> DataFrame:
    return reaching(index.chunks, plan.halo).select("seq_id", "start", "body", "halo", "seq_len")


def _batch(rows: list[tuple], schema: str) -> pa.RecordBatch:
    types = {"int": pa.int32(), "long": pa.int64(), "string": pa.string()}
    fields = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(v, types[t]) for v, (_, t) in zip(zip(*rows, strict=True), fields, strict=True)], names=[x for x, _ in fields])


MET = "spec int, seq_id string, query_id string, page long, read long, cells long"


def _counter(plan: _Plan) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read: dict[int, int] = {}
        cells: dict[int, int] = {}
        for strip in _strips(plan, batches):
            both = []
            for x, ask, at in strip.kept():
                hit = strip.pages(len(x.q), at)
                cells[ask.spec] = cells.get(ask.spec, 0) + len(at)
                read[ask.spec] = read.get(ask.spec, 0) + int(np.count_nonzero(hit & ~strip.shared))
                for page in np.flatnonzero(hit & strip.shared).tolist():
                    no = int(strip.page_row[page])
                    both.append((ask.spec, strip.rows[no][0], ask.query_id, page - int(strip.first_page[no]), 1, 0))
            if both:
                yield _batch(both, MET)
        if cells:
            yield _batch([(no, None, None, None, read[no], n) for no, n in cells.items()], MET)

    return run


def costs(index: BoxIndex, searches: list[list[Query]]) -> DataFrame:
    """spec, read, cells_kept of each search (its number in the list; none for one that keeps nothing), in one pass over the letters.

    Tasks count; only pages that cells of two chunks can meet are rows, and are made one.
    """
    met = _chunks(index, plan := _Plan(index, searches)).mapInArrow(_counter(plan), MET)
    one = met.groupBy("spec", "seq_id", "query_id", "page").agg(F.sum("read").alias("read"), F.sum("cells").alias("cells"))
    return one.groupBy("spec").agg(F.sum(F.when(F.col("seq_id").isNull(), F.col("read")).otherwise(1)).cast("long").alias("read"), F.sum("cells").cast("long").alias("cells_kept"))


def _parts(q: str, r: int) -> list[str]:
    """Of ``r + 1`` parts of a query, ``r`` edits leave one whole."""
    at = [len(q) * i // (r + 1) for i in range(r + 2)]
    return [q[i:j] for i, j in zip(at, at[1:], strict=False)]


def _finder(plan: _Plan) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for strip in _strips(plan, batches):
            out = []
            for x, ask, at in strip.kept():
                m, parts = len(x.q), _parts(x.q, ask.radius)
                for no, place in zip(strip.row[at].tolist(), strip.place[at].tolist(), strict=True):
                    seq_id, start, *_ = strip.rows[no]
                    t = strip.texts[no][place - start : place - start + plan.c - 1 + m]
                    if any(p in t for p in parts):
                        for i, _ in rs.fitting(x.q, ask.radius, t, plan.c, [m], myers):
                            d = myers(x.q, t[i : i + m])[m]
                            if d <= ask.radius:
                                out.append((ask.query_id, seq_id, place + i, m, d))
            if out:
                yield _batch(out, rs.ANSWER)

    return run


def answers(index: BoxIndex, queries: list[Query]) -> DataFrame:
    """query_id, seq_id, start, len, distance: answers in the kept cells, verified in the task that read their letters."""
    plan = _Plan(index, [queries])
    return _chunks(index, plan).mapInArrow(_finder(plan), rs.ANSWER)
