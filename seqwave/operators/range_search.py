"""Range search: lower bounds on boxes, one shuffle to add them up, verification of what is left.

A *cell* is a run of ``capacity`` start positions.  Every piece of a query bounds, through the boxes that
can hold its image, how many edits fall on it; a cell stays if the least bounds of all pieces add up to
at most the radius.  Near the ends of a string the half-difference bound does not hold for windows that
cannot be centred, so boxes there use counts alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet
from seqwave.functions.editing import column_distances, myers
from seqwave.operators.index import BoxIndex
from seqwave.plans.pieces import Query, piece_rows, pieces_table, query_table
from seqwave.plans.settling import settle

CELL = ["query_id", "seq_id", "cell"]
PAGE = 1024
BOUNDS = ["query_id", "piece_no", "n_pieces", "offset", "m", "radius", "shift", "w", "seq_id", "box_no", "start_lo", "start_hi", "seq_len", "fd"]
#: Dimensions from which bounds are computed on Arrow batches.
WIDE_FROM = 16
#: Boxes whose corners are looked at together: small enough for a core's cache.
STRIP = 2048


def _sum(parts: list[Column]) -> Column:
    return reduce(lambda x, y: x + y, parts)


def _gaps(v: str, n: int) -> tuple[Column, Column]:
    """How far the piece lies above the box's high corner, and under its low corner."""
    over = [F.greatest(F.lit(0), F.col(f"u_{v}")[i] - F.col(f"{v}_hi_{i}")) for i in range(n)]
    under = [F.greatest(F.lit(0), F.col(f"{v}_lo_{i}") - F.col(f"u_{v}")[i]) for i in range(n)]
    return _sum(over), _sum(under)


def box_distance(alphabet: Alphabet, coefs: int, reach: Column | None = None) -> Column:
    """Lower bound of a piece (columns ``u_a``, ``u_b``) to all windows of a box.

    Piece and windows are equally long, so surplus and deficit of the counts are equal and the larger gap
    bounds both; the same holds for the half differences.  ``reach``: edits that may shift the window; boxes
    it takes to a string's end use counts only.
    """
    n = len(alphabet)
    counts = F.greatest(*_gaps("a", n)).cast("double")
    if coefs == 1:
        return counts
    both = F.greatest(counts, (counts + F.greatest(*_gaps("b", n))) / 2)
    if reach is None:
        return both
    edge = (F.col("start_lo") <= reach) | (F.col("start_hi") >= F.col("seq_len") - F.col("w") - reach)
    return F.when(edge, counts).otherwise(both)


def box_distance_loose(alphabet: Alphabet) -> Column:
    """The two-coefficient formula with the gaps put in as they are (an ablation)."""
    n = len(alphabet)
    (oa, ua), (ob, ub) = _gaps("a", n), _gaps("b", n)
    pos, neg = oa + ob, ua + ub
    return F.greatest(F.greatest(oa, ua).cast("double"), F.least(2 * F.abs(pos - neg), pos + neg) / 4.0)


def _envelope(boxes: DataFrame, pieces: list[dict], alphabet: Alphabet) -> DataFrame:
    """Plain comparisons that every box in reach meets; they are pushed into the Parquet scan."""
    by_w: dict[int, list] = {}
    for p in pieces:
        by_w.setdefault(p["w"], []).append(p)
    parts = []
    for w, own in sorted(by_w.items()):
        ok = F.col("level") == w.bit_length() - 1
        r = max(p["radius"] for p in own)
        if r >= 0:
            for i in range(len(alphabet)):
                u = [p["a"][i] for p in own]
                ok = ok & (F.col(f"a_hi_{i}") >= min(u) - r) & (F.col(f"a_lo_{i}") <= max(u) + r)
        parts.append(ok)
    return boxes.where(reduce(lambda x, y: x | y, parts)) if parts else boxes.where(F.lit(False))


def _wide_bounds(pieces: list[dict], letters: int, coefs: int, capacity: int):
    """Bounds of boxes to pieces with vectors, for wide alphabets: sums over dozens of columns make one
    generated method that is too long for the JVM to compile."""
    by_w: dict[int, list[dict]] = {}
    for p in pieces:
        by_w.setdefault(p["w"], []).append(p)

    kinds = (("query_id", pa.string()), ("piece_no", pa.int32()), ("n_pieces", pa.int32()), ("offset", pa.int32()), ("m", pa.int32()), ("radius", pa.int32()))
    fixed = {width: {x: pa.array([p[x] for p in own], t) for x, t in kinds} for width, own in by_w.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            w, start, end, size = (b.column(x).to_numpy() for x in ("w", "start_lo", "start_hi", "seq_len"))
            for width, own in by_w.items():
                here = np.flatnonzero(w == width)
                # counts, and what they sum up to, are at most the width
                kind = np.int8 if coefs == 1 and width < 128 else np.int16 if width < 1 << 14 else np.int32
                total = kind if kind is np.int8 else np.int32
                u = [{v: np.array(p[v], kind)[:, None] for v in "ab"[:coefs]} for p in own]
                for s in range(0, len(here), STRIP):
                    at = here[s : s + STRIP]
                    lo, hi = ({v: np.stack([b.column(f"{v}_{side}_{i}").to_numpy()[at].astype(kind) for i in range(letters)]) for v in "ab"[:coefs]} for side in ("lo", "hi"))
                    hits: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
                    for no, p in enumerate(own):
                        r, x = p["radius"], u[no]
                        over = np.maximum(x["a"] - hi["a"], 0).sum(axis=0, dtype=total)
                        # most boxes are out of reach by one side alone
                        k = np.flatnonzero(over <= r) if r >= 0 else np.arange(len(at))
                        if not len(k):
                            continue
                        under = np.maximum(lo["a"][:, k] - x["a"], 0).sum(axis=0, dtype=total)
                        fd = np.maximum(over[k], under).astype(float)
                        if coefs == 2:
                            reach, rows = r if r >= 0 else capacity, at[k]
                            edge = (start[rows] <= reach) | (end[rows] >= size[rows] - width - reach)
                            half = np.maximum(np.maximum(x["b"] - hi["b"][:, k], 0).sum(axis=0, dtype=total), np.maximum(lo["b"][:, k] - x["b"], 0).sum(axis=0, dtype=total))
                            fd = np.where(edge, fd, np.maximum(fd, (fd + half) / 2))
                        if r >= 0:
                            near = fd <= r
                            k, fd = k[near], fd[near]
                        if len(k):
                            hits.append((np.full(len(k), no), at[k], fd))
                    if hits:
                        piece, rows, fd = (np.concatenate(x) for x in zip(*hits, strict=True))
                        taken = b.select(["w", "seq_id", "box_no", "start_lo", "start_hi", "seq_len"]).take(pa.array(rows))
                        out = {x: v.take(pa.array(piece)) for x, v in fixed[width].items()} | {x: taken.column(x) for x in taken.schema.names} | {"fd": pa.array(fd)}
                        yield pa.RecordBatch.from_arrays(list(out.values()), names=list(out))

    return run


WIDE = "query_id string, piece_no int, n_pieces int, offset int, m int, radius int, w int, seq_id string, box_no long, start_lo long, start_hi long, seq_len long, fd double"


#: Pairs of a piece and a super-box up to this number are sent to the boxes; more of them are joined by a shuffle.
PAIRS_SENT = 200_000


def reached(index: BoxIndex, queries: list[Query], coefs: int) -> DataFrame:
    """query_id, piece_no, w, seq_id, super_no: super-boxes that a piece reaches.

    A super-box holds the corners of its boxes and touches a string's end if one of them does, so its bound is
    at most each of theirs: no box in reach is left out.
    """
    supers = index.supers.withColumnRenamed("super_no", "box_no")
    bounds = piece_bounds(index.with_boxes(supers).without_supers(), queries, coefs)
    return bounds.select("query_id", "piece_no", "w", "seq_id", F.col("box_no").alias("super_no"))


def piece_bounds(index: BoxIndex, queries: list[Query], coefs: int | None = None, mode: str = "window", shift: int | None = None) -> DataFrame:
    """Every (piece, box) in reach with its bound ``fd``: the partial range queries, by boxes alone.

    ``shift``: how far a piece's image may stand off; by default as far as the radius allows (equal
    numbers of inserts and deletes if answers are as long as the query).  A negative radius is none.
    """
    spark = index.boxes.sparkSession
    coefs = min(index.coefs, coefs or index.coefs)
    pieces = piece_rows(queries, index.alphabet, index.min_exp, index.levels)
    table = pieces_table(spark, queries, index.alphabet, index.min_exp, index.levels)
    kept = _envelope(index.boxes, pieces, index.alphabet)
    pairs = None
    if index.supers is not None and all(p["radius"] >= 0 for p in pieces):
        pairs = settle(reached(index, queries, coefs))
        few = pairs.limit(PAIRS_SENT + 1).count() <= PAIRS_SENT
        kept = kept.withColumn("super_no", F.floor(F.col("box_no") / index.group))
    far = F.lit(shift) if shift is not None else F.floor(F.col("radius") / 2) if mode == "window" else F.col("radius")
    if coefs * len(index.alphabet) > WIDE_FROM:
        if pairs is not None:
            groups = pairs.select("w", "seq_id", "super_no").distinct()
            kept = kept.join(F.broadcast(groups) if few else groups, ["w", "seq_id", "super_no"], "left_semi").select(*index.boxes.columns)
        made = kept.mapInArrow(_wide_bounds(pieces, len(index.alphabet), coefs, index.capacity), WIDE)
        return made.withColumn("shift", far.cast("int")).select(*BOUNDS)
    p = table.withColumnRenamed("a", "u_a").withColumnRenamed("b", "u_b").withColumnRenamed("w", "piece_w").withColumn("shift", far.cast("int"))
    if pairs is None:
        near = kept.join(F.broadcast(p), F.col("w") == F.col("piece_w"))
    else:
        near = kept.join(F.broadcast(pairs) if few else pairs, ["w", "seq_id", "super_no"]).join(F.broadcast(p), ["query_id", "piece_no"])
    # a seed ranking (no radius) uses counts at ends within one box
    reach = F.when(F.col("radius") >= 0, F.col("radius")).otherwise(F.lit(index.capacity))
    out = near.withColumn("fd", box_distance(index.alphabet, coefs, reach))
    return out.where((F.col("radius") < 0) | (F.col("fd") <= F.col("radius"))).select(*BOUNDS)


def _last_cell(mode: str, capacity: int) -> Column:
    """Number of the last cell that can hold the start of an answer."""
    least = F.col("m") if mode == "window" else F.greatest(F.lit(1), F.col("m") - F.greatest(F.col("radius"), F.lit(0)))
    return F.floor((F.col("seq_len") - least) / capacity)


def to_cells(bounds: DataFrame, capacity: int, mode: str) -> DataFrame:
    """Bounds of boxes handed to the cells that they serve; the last box serves all later cells too."""
    c = F.lit(capacity)
    first = F.greatest(F.lit(0), F.ceil((F.col("start_lo") - F.col("offset") - F.col("shift") - c + 1) / c))
    fits = F.floor((F.col("start_hi") - F.col("offset") + F.col("shift")) / c)
    top = _last_cell(mode, capacity)
    last = F.when(F.col("start_hi") >= F.col("seq_len") - F.col("w"), top).otherwise(F.least(fits, top))
    at = bounds.withColumn("lo", first.cast("long")).withColumn("hi", last.cast("long")).where("hi >= lo")
    return at.select("query_id", "seq_id", F.explode(F.sequence("lo", "hi")).alias("cell"), "piece_no", "n_pieces", "radius", "m", "seq_len", "fd")


def _short(index: BoxIndex, queries: list[Query], mode: str) -> DataFrame:
    """Zero bounds for pieces longer than a string that may still hold an answer."""
    spark = index.boxes.sparkSession
    p = F.broadcast(pieces_table(spark, queries, index.alphabet, index.min_exp, index.levels))
    seqs = index.chunks.where("chunk_no = 0").select("seq_id", "seq_len")
    at = seqs.join(p, F.col("seq_len") < F.col("w")).withColumn("top", _last_cell(mode, index.capacity).cast("long")).where("top >= 0")
    return at.select("query_id", "seq_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("top"))).alias("cell"), "piece_no", "n_pieces", "radius", "m", "seq_len", F.lit(0.0).alias("fd"))


def chain(cells: DataFrame, plan: str = "fused", order: str = "asc") -> DataFrame:
    """query_id, seq_id, cell, bound, m, seq_len of the cells whose pieces' least bounds fit the radius.

    ``fused`` adds all pieces up after one shuffle; ``progressive`` takes a piece at a time off the
    remaining radius (``order``: short pieces first or long ones).
    """
    fits = (F.col("radius") < 0) | (F.col("bound") <= F.col("radius"))
    if plan == "fused":
        least = cells.groupBy(*CELL, "piece_no").agg(F.min("fd").alias("fd"), F.first("n_pieces").alias("n_pieces"), F.first("radius").alias("radius"), F.first("m").alias("m"), F.first("seq_len").alias("seq_len"))
        total = least.groupBy(*CELL).agg(F.sum("fd").alias("bound"), F.count("*").alias("k"), F.first("n_pieces").alias("n_pieces"), F.first("radius").alias("radius"), F.first("m").alias("m"), F.first("seq_len").alias("seq_len"))
        return total.where(fits & (F.col("k") == F.col("n_pieces"))).select(*CELL, "bound", "m", "seq_len")
    rank = F.col("piece_no") if order == "asc" else F.col("n_pieces") - 1 - F.col("piece_no")
    least = cells.groupBy(*CELL, rank.alias("rank")).agg(F.min("fd").alias("fd"), F.first("n_pieces").alias("n_pieces"), F.first("radius").alias("radius"), F.first("m").alias("m"), F.first("seq_len").alias("seq_len"))
    most = cells.agg(F.max("n_pieces")).first()[0] or 0
    state = least.where("rank = 0").drop("rank").withColumnRenamed("fd", "bound").where(fits)
    for k in range(1, most):
        step = least.where(F.col("rank") == k).select(*CELL, "fd")
        state = state.join(step, CELL, "left").where((F.col("n_pieces") <= k) | F.col("fd").isNotNull())
        state = state.withColumn("bound", F.col("bound") + F.coalesce("fd", F.lit(0.0))).drop("fd").where(fits)
    return state.select(*CELL, "bound", "m", "seq_len")


def candidate_cells(index: BoxIndex, queries: list[Query], mode: str = "window", plan: str = "fused", order: str = "asc", coefs: int | None = None) -> DataFrame:
    bounds = piece_bounds(index, queries, coefs, mode)
    cells = to_cells(bounds, index.capacity, mode).unionByName(_short(index, queries, mode))
    return chain(cells, plan, order)


def regions(cells: DataFrame, capacity: int, radius: Column) -> DataFrame:
    """query_id, seq_id, lo, hi (exclusive): letters to read, overlapping and touching runs merged."""
    lo = F.col("cell") * capacity
    each = cells.select("query_id", "seq_id", lo.alias("lo"), F.least(F.col("seq_len"), lo + capacity - 1 + F.col("m") + radius).alias("hi"))
    w = Window.partitionBy("query_id", "seq_id").orderBy("lo", "hi")
    before = F.max("hi").over(w.rowsBetween(Window.unboundedPreceding, -1))
    marked = each.withColumn("new", F.when(before.isNull() | (F.col("lo") > before), 1).otherwise(0))
    marked = marked.withColumn("island", F.sum("new").over(w))
    return marked.groupBy("query_id", "seq_id", "island").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).drop("island")


def candidate_regions(index: BoxIndex, queries: list[Query], mode: str = "window", **how) -> DataFrame:
    """Pruning only: regions that any other search tool may be run on."""
    cells = candidate_cells(index, queries, mode, **how)
    r = F.broadcast(query_table(index.boxes.sparkSession, queries).select("query_id", "radius"))
    return regions(cells.join(r, "query_id"), index.capacity, F.greatest(F.col("radius"), F.lit(0)))


#: Surviving cells up to this number are sent to the chunks; more of them are joined by a shuffle.
CELLS_SENT = 200_000
#: Chunks up to this number are named in the filter that reads them.
CHUNKS_NAMED = 1000


def fetch(cells: DataFrame, index: BoxIndex, behind: Column, most: int) -> DataFrame:
    """``cells`` (query_id, seq_id, cell, seq_len, ...) with ``lo`` and their text ``t``: the cell's own starts and
    the ``behind`` letters that answers at its last start need (at most ``most``).

    Only the chunks that hold surviving cells are read: few cells go to the chunks (no text is shuffled but
    that of cells) and their sequences and chunk numbers to the scan's filter.  A cell whose text crosses
    chunk borders is put together from its parts, unless the chunks' halo covers it.
    """
    c, size = index.capacity, index.chunk_len
    cells = settle(cells)
    at = cells.withColumn("lo", (F.col("cell") * c).cast("long"))
    at = at.withColumn("__hi", F.least(F.col("seq_len"), F.col("lo") + c - 1 + behind))
    first, last = F.floor(F.col("lo") / size), F.floor((F.col("__hi") - 1) / size)
    near = index.chunks.schema["halo"].metadata.get("halo", -1) >= most + c
    each = at.withColumn("chunk_no", first if near else F.explode(F.sequence(first, last))).withColumnRenamed("seq_len", "__n")
    few = cells.limit(CELLS_SENT + 1).count() <= CELLS_SENT
    chunks = index.chunks.select("seq_id", "chunk_no", "start", F.concat("body", "halo").alias("__text") if near else F.col("body").alias("__text"))
    if few:
        names = each.select("seq_id", "chunk_no").distinct().limit(CHUNKS_NAMED + 1).collect()  # bounded
        if len(names) <= CHUNKS_NAMED:
            chunks = chunks.where(F.col("seq_id").isin(sorted({r["seq_id"] for r in names})) & F.col("chunk_no").isin(sorted({r["chunk_no"] for r in names})))
        each = F.broadcast(each)
    got = chunks.join(each, ["seq_id", "chunk_no"])
    lo = F.greatest(F.col("lo"), F.col("start"))
    part = F.substring("__text", (lo - F.col("start") + 1).cast("int"), F.greatest(F.lit(0).cast("long"), F.col("__hi") - lo).cast("int"))
    got = got.withColumn("t", part).withColumnRenamed("__n", "seq_len").drop("__text", "start")
    if not near:
        keys = [x for x in got.columns if x not in ("chunk_no", "t", "__hi")]
        whole = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("chunk_no", "t"))), lambda x: x["t"]), "")
        got = got.groupBy(*keys).agg(whole.alias("t"))
    # few rows with much work in each: they may not stay where their chunks are
    n = 4 * got.sparkSession.sparkContext.defaultParallelism
    return got.select(*cells.columns, "lo", "t").repartition(n, *CELL)


def verify(cells: DataFrame, index: BoxIndex, queries: list[Query], mode: str = "window", verifier: str = "auto") -> DataFrame:
    """query_id, seq_id, start, len, distance: answers in the cells.

    ``verifier``: ``native`` (the engine's bounded edit distance of every window), ``bitparallel`` (a pass of the
    free-start distances over the cell's text, then the distance of starts that can be answers), ``dp`` (the same
    by columns of dynamic programming) or ``cascade`` (that pass, then the engine's distance of what it leaves);
    ``auto`` is ``bitparallel`` for queries from ``LONG`` letters on.  All windows of a cell are tested inside one
    row, so nothing is multiplied.
    """
    spark = index.boxes.sparkSession
    c = index.capacity
    if verifier not in VERIFIERS:
        raise ValueError(f"verifier is one of {', '.join(VERIFIERS)}")
    behind = F.col("m") if mode == "window" else F.col("m") + F.col("radius")
    q = F.broadcast(query_table(spark, queries).select("query_id", "q", "radius"))
    most = max(len(x.q) + (0 if mode == "window" else max(0, x.radius or 0)) for x in queries)
    asked = cells.select(*CELL, "m", "seq_len").join(F.broadcast(query_table(spark, queries).select("query_id", "radius")), "query_id")
    got = fetch(asked, index, behind, most).drop("radius").join(q, "query_id")
    if verifier == "auto":
        verifier = "bitparallel" if max(len(x.q) for x in queries) >= LONG else "native"
    if verifier == "cascade":
        left = got.select("query_id", "seq_id", "lo", "q", "radius", "t").mapInArrow(_verifier(mode, c, verifier), LEFT).join(q, "query_id")
        near = F.filter(F.transform("fit", lambda n: F.struct(n.alias("n"), F.call_function("levenshtein", F.substring("t", F.lit(1), n), F.col("q"), F.col("radius")).alias("d"))), lambda x: x["d"] >= 0)
        return left.select("query_id", "seq_id", "start", F.explode_outer(near).alias("x")).where("x is not null").select("query_id", "seq_id", "start", F.col("x.n").alias("len"), F.col("x.d").cast("int").alias("distance"))
    if verifier != "native":
        return got.select("query_id", "seq_id", "lo", "q", "radius", "t").mapInArrow(_verifier(mode, c, verifier), ANSWER)
    starts = F.sequence(F.lit(0), F.lit(c - 1))
    if mode == "window":
        span = lambda i: F.array(F.struct(i.alias("i"), F.col("m").alias("n")))
    else:
        span = lambda i: F.transform(F.sequence(F.greatest(F.lit(1), F.col("m") - F.col("radius")), F.col("m") + F.col("radius")), lambda k: F.struct(i.alias("i"), k.alias("n")))
    tried = F.filter(F.flatten(F.transform(starts, span)), lambda x: x["i"] + x["n"] <= F.length("t"))
    far = lambda x: F.call_function("levenshtein", F.substring("t", x["i"] + 1, x["n"]), F.col("q"), F.col("radius"))
    found = F.filter(F.transform(tried, lambda x: F.struct(x["i"].alias("i"), x["n"].alias("n"), far(x).alias("d"))), lambda x: x["d"] >= 0)
    # an inner explode would have its input computed once more, by a filter on its size
    hits = got.select("query_id", "seq_id", "lo", F.explode_outer(found).alias("x")).where("x is not null")
    return hits.select("query_id", "seq_id", (F.col("lo") + F.col("x.i")).cast("long").alias("start"), F.col("x.n").cast("int").alias("len"), F.col("x.d").cast("int").alias("distance"))


VERIFIERS = ("auto", "native", "bitparallel", "dp", "cascade")
LONG = 128
LEFT = "query_id string, seq_id string, start long, t string, fit array<int>"
ANSWER = "query_id string, seq_id string, start long, len int, distance int"


def fitting(q: str, r: int, t: str, capacity: int, spans, far) -> Iterator[tuple[int, list[int]]]:
    """The starts of a cell's text ``t`` with the lengths that can be answers: they end where the best substring
    ending there is near enough."""
    ends = far(q, t, free_start=True)
    for i in range(min(capacity, len(t))):
        fit = [n for n in spans if i + n <= len(t) and ends[i + n] <= r]
        if fit:
            yield i, fit


def _verifier(mode: str, capacity: int, how: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        far = column_distances if how == "dp" else myers
        kinds = [pa.string(), pa.string(), pa.int64(), *((pa.string(), pa.list_(pa.int32())) if how == "cascade" else (pa.int32(), pa.int32()))]
        names = ["query_id", "seq_id", "start", *(("t", "fit") if how == "cascade" else ("len", "distance"))]
        for b in batches:
            out: list[tuple] = []
            for qid, seq_id, lo, q, r, t in zip(*(b.column(x).to_pylist() for x in ("query_id", "seq_id", "lo", "q", "radius", "t")), strict=True):
                m = len(q)
                spans = [m] if mode == "window" else range(max(1, m - r), m + r + 1)
                for i, fit in fitting(q, r, t, capacity, spans, far):
                    if how == "cascade":
                        out.append((qid, seq_id, lo + i, t[i : i + fit[-1]], fit))
                    else:
                        d = far(q, t[i : i + fit[-1]])
                        out += [(qid, seq_id, lo + i, n, int(d[n])) for n in fit if d[n] <= r]
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(cols, kinds, strict=True)], names=names)

    return run


def one_per(answers: DataFrame, what: str) -> DataFrame:
    """Best answer of each start or end: least distance, then shortest."""
    if what not in ("best_per_start", "best_per_end"):
        raise ValueError("mode is window, all, best_per_start or best_per_end")
    key = F.col("start") if what == "best_per_start" else F.col("start") + F.col("len")
    w = Window.partitionBy("query_id", "seq_id", key).orderBy("distance", "len", "start")
    return answers.withColumn("nth", F.row_number().over(w)).where("nth = 1").drop("nth")


def range_search(index: BoxIndex, queries: list[Query], mode: str = "window", plan: str = "fused", order: str = "asc", coefs: int | None = None, verifier: str = "auto") -> DataFrame:
    """All substrings within each query's radius.

    ``mode``: ``window`` (answers as long as the query), ``all`` lengths, ``best_per_start`` or
    ``best_per_end``.  Queries shorter than the smallest window have no pieces: they are scanned.
    """
    from seqwave.operators.baselines import scan_range

    spark = index.boxes.sparkSession
    inner = "window" if mode == "window" else "all"
    long = [x for x in queries if len(x.q) >= 1 << index.min_exp]
    short = [x for x in queries if len(x.q) < 1 << index.min_exp]
    out = spark.createDataFrame([], "query_id string, seq_id string, start long, len int, distance int")
    if long and index.in_place and inner == "window" and plan == "fused" and verifier == "auto" and all(x.radius is not None and x.radius >= 0 for x in long):
        from seqwave.operators import in_place

        out = out.unionByName(in_place.answers(index, long))
    elif long:
        out = out.unionByName(verify(candidate_cells(index, long, inner, plan, order, coefs), index, long, inner, verifier))
    if short:
        out = out.unionByName(scan_range(index.chunks, short, inner))
    return out if mode in ("window", "all") else one_per(out, mode)
