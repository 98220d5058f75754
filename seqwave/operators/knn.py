"""k-nearest substrings: seeds, a radius from them, a range search with it.

``two_phase``: the closest cells by box bounds are read, the k-th least edit distance found there is the
radius.  ``points``: the k windows with the least bound of their own give the radius.  ``iterative``:
after the seeds, cells are verified in rising order of their bound until the bound passes the k-th
distance found.  All give the same answers.

``mode``: ``window`` (windows of the query's length, the default), ``all`` (substrings of any length) or
``non_overlapping`` (windows taken in rising order of distance, those that share letters with a closer one left
out).  Ties go by (seq_id, start, len).
"""

from __future__ import annotations

import bisect
import heapq
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet
from seqwave.functions.editing import myers
from seqwave.operators.baselines import _rows, check_cover, least_k, scan_knn, whole_rows
from seqwave.operators.index import BoxIndex, cumulative
from seqwave.operators.range_search import CELL, _short, candidate_cells, chain, fetch, piece_bounds, range_search, to_cells, verify
from seqwave.plans.pieces import Query, query_table
from seqwave.plans.settling import settle


def rank_cells(index: BoxIndex, queries: list[Query], coefs: int | None = None) -> DataFrame:
    """Cells with the summed bounds of the boxes aligned with them: a ranking only, which must not stop a search."""
    free = [Query(x.query_id, x.q) for x in queries]
    bounds = piece_bounds(index, free, coefs, "window", shift=0)
    return chain(to_cells(bounds, index.capacity, "window").unionByName(_short(index, free, "window")))


def seed_cells(index: BoxIndex, queries: list[Query], seed_boxes: str | int = "k", coefs: int | None = None) -> DataFrame:
    """The closest cells of each query: ``k`` of them, as many as hold k windows (``enough``), or a number.

    Each partition first cuts to its own best, so no query's cells meet in one task.
    """
    most = max(x.k for x in queries)
    want = query_table(index.boxes.sparkSession, queries).select("query_id", "k")
    ranked = rank_cells(index, queries, coefs).withColumn("part", F.pmod(F.xxhash64("seq_id", "cell"), F.lit(64)))
    n = most if seed_boxes in ("k", "enough") else int(seed_boxes)
    first = Window.partitionBy("query_id", "part").orderBy("bound", "seq_id", "cell")
    cut = ranked.withColumn("nth", F.row_number().over(first)).where(F.col("nth") <= n)
    every = Window.partitionBy("query_id").orderBy("bound", "seq_id", "cell")
    best = cut.withColumn("nth", F.row_number().over(every)).join(F.broadcast(want), "query_id")
    held = F.least(F.lit(index.capacity), F.col("seq_len") - F.col("m") - F.col("cell") * index.capacity + 1)
    best = best.withColumn("held", F.sum(held).over(every) - held)
    if seed_boxes == "enough":
        best = best.where("held < k")
    elif seed_boxes == "k":
        best = best.where("nth <= k")
    else:
        best = best.where((F.col("nth") <= n) | (F.col("held") < F.col("k")))
    return best.select(*CELL, "m", "seq_len", "bound")


def _closest(queries: list[Query], letters: str, coefs: int, how: str):
    """Arrow function over (seq_id, chunk_no, start, body, halo, seq_len[, query_id]): per row, windows with their distances.

    ``best``: the k windows with the least bounds.  ``all``: the row's k closest windows; a pass of free-start
    distances and the bounds say which windows need their own distance.  ``anchors``: the window that the pass
    shows to be closest, and around it the distances that shifting by a letter can give at most.
    """
    by_id = {x.query_id: x for x in queries}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column("query_id").to_pylist() if "query_id" in b.schema.names else [None] * b.num_rows
            for (seq_id, _, start, body, halo, seq_len), only in zip(_rows(b), ids, strict=True):
                text = body + halo
                c = cumulative(text, letters)
                out = []
                for x in [by_id[only]] if only is not None else queries:
                    m = len(x.q)
                    check_cover(text, len(body), m, seq_len - start)
                    n = min(len(body), seq_len - start - m + 1)
                    if n <= 0:
                        continue
                    h = m // 2
                    left, u = (np.array([s.count(z) for z in letters]) for s in (x.q[:h], x.q))
                    a = u - (c[m : m + n] - c[:n])
                    bound = np.maximum(np.maximum(a, 0).sum(1), np.maximum(-a, 0).sum(1)).astype(float)
                    if coefs == 2:
                        d = 2 * (left - (c[h : h + n] - c[:n])) - a
                        pos, neg = np.maximum(a, 0).sum(1) + np.maximum(d, 0).sum(1), np.maximum(-a, 0).sum(1) + np.maximum(-d, 0).sum(1)
                        bound = np.maximum(bound, np.maximum(2 * np.abs(pos - neg), pos + neg) / 4)
                    if how == "best":
                        out += [(x.query_id, seq_id, start + i, float(bound[i]), myers(x.q, text[i : i + m])[-1]) for i in np.argsort(bound, kind="stable")[: x.k].tolist()]
                        continue
                    least = np.maximum(bound, np.array(myers(x.q, text[: n + m - 1], free_start=True)[m : m + n]))
                    if how == "anchors":
                        at = int(np.argmin(least))
                        most = np.minimum(myers(x.q, text[at : at + m])[-1] + 2 * np.abs(np.arange(n) - at), m)
                        out += [(x.query_id, seq_id, start + i, float(bound[i]), int(most[i])) for i in np.argsort(most, kind="stable")[: x.k].tolist()]
                        continue
                    best: list[int] = []  # the k least distances so far, negated
                    for i in np.argsort(least, kind="stable").tolist():
                        if len(best) == x.k and least[i] >= -best[0]:
                            break
                        out.append((x.query_id, seq_id, start + i, float(bound[i]), myers(x.q, text[i : i + m])[-1]))
                        (heapq.heappushpop if len(best) == x.k else heapq.heappush)(best, -out[-1][4])
                cols = list(zip(*out, strict=True)) or [()] * 5
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(cols, (pa.string(), pa.string(), pa.int64(), pa.float64(), pa.int32()), strict=True)], names=["query_id", "seq_id", "start", "bound", "distance"])

    return run


POINTS = "query_id string, seq_id string, start long, bound double, distance int"


def _cell_texts(cells: DataFrame, index: BoxIndex, queries: list[Query]) -> DataFrame:
    """Cells as small chunks: their own starts and the letters behind."""
    c = index.capacity
    got = fetch(cells.select(*CELL, "m", "seq_len"), index, F.col("m"), max(len(x.q) for x in queries))
    return got.select("query_id", "seq_id", F.lit(0).cast("long").alias("chunk_no"), F.col("lo").alias("start"), F.substring("t", F.lit(1), F.lit(c)).alias("body"), F.substring("t", F.lit(c + 1), F.col("m")).alias("halo"), "seq_len")


def seed_radius(points: DataFrame, queries: list[Query]) -> dict[str, int]:
    """k-th least distance among verified windows; the query's length where fewer exist."""
    wanted = {x.query_id: x.k for x in queries}
    rows = least_k(points, queries, ["distance", "seq_id", "start"]).select("query_id", "rank", "distance")
    k = F.broadcast(query_table(points.sparkSession, queries).select("query_id", "k"))
    found = {r["query_id"]: r["distance"] for r in rows.join(k, "query_id").where("rank = k").collect() if wanted.get(r["query_id"])}  # one row a query
    return {x.query_id: found.get(x.query_id, len(x.q)) for x in queries}


def seed_points(index: BoxIndex, queries: list[Query], seed_boxes: str | int = "k", coefs: int | None = None, verify_all: bool | str = True, cells: DataFrame | None = None) -> DataFrame:
    """Windows of the seed cells with their distances (or, by ``anchors``, with what these are at most)."""
    letters, n = index.alphabet.letters, min(index.coefs, coefs or index.coefs)
    texts = _cell_texts(seed_cells(index, queries, seed_boxes, coefs) if cells is None else cells, index, queries)
    return texts.mapInArrow(_closest(queries, letters, n, verify_all if isinstance(verify_all, str) else "all" if verify_all else "best"), POINTS)


def radii(index: BoxIndex, queries: list[Query], strategy: str, seed_boxes: str | int, coefs: int | None, verify_all: bool | str) -> dict[str, int]:
    if strategy == "points":
        letters, n = index.alphabet.letters, min(index.coefs, coefs or index.coefs)
        near = whole_rows(index.chunks, queries).mapInArrow(_closest(queries, letters, n, "best"), POINTS)
        return seed_radius(least_k(near, queries, ["bound", "seq_id", "start"]).drop("rank"), queries)
    return seed_radius(seed_points(index, queries, seed_boxes, coefs, verify_all), queries)


def knn_search(index: BoxIndex, queries: list[Query], strategy: str = "two_phase", seed_boxes: str | int = "k", coefs: int | None = None, plan: str = "fused", verify_all: bool | str = True, mode: str = "window", verifier: str = "auto") -> DataFrame:
    """query_id, seq_id, start, len, distance, rank of the ``k`` closest substrings of each query.

    ``verify_all``: the k closest windows of each seed cell are found; else only the k windows with the least
    bounds of each cell are measured, or (``anchors``) one window of each cell, from which its neighbours' distances are
    bounded: larger, still sufficient, radii.
    """
    if mode not in ("window", "all", "non_overlapping"):
        raise ValueError("mode is window, all or non_overlapping")
    long = [x for x in queries if len(x.q) >= 1 << index.min_exp]
    short = [x for x in queries if len(x.q) < 1 << index.min_exp]
    r1 = radii(index, long, strategy, seed_boxes, coefs, verify_all) if long else {}
    ranged = [Query(x.query_id, x.q, r1.get(x.query_id, len(x.q)), x.k) for x in queries]
    if mode == "non_overlapping":
        return _apart(index, ranged, coefs, verifier)
    if mode == "all":
        return least_k(range_search(index, ranged, "all", plan, coefs=coefs, verifier=verifier), ranged, ORDER)
    parts = []
    if long:
        near = ranged_only(ranged, long)
        cells = candidate_cells(index, near, "window", plan, coefs=coefs)
        found = _iterated(cells, index, near, verifier) if strategy == "iterative" else verify(cells, index, near, verifier=verifier)
        parts.append(top_k(found, near))
    if short:
        parts.append(scan_knn(index.chunks, short).select("query_id", "seq_id", "start", "len", "distance", "rank"))
    return reduce(DataFrame.unionByName, parts)


ORDER = ["distance", "seq_id", "start", "len"]


def ranged_only(ranged: list[Query], some: list[Query]) -> list[Query]:
    ids = {x.query_id for x in some}
    return [x for x in ranged if x.query_id in ids]


def top_k(found: DataFrame, queries: list[Query]) -> DataFrame:
    return least_k(found, queries, ORDER)


def _greedy(rows: pd.DataFrame) -> pd.DataFrame:
    """Hits of one run of overlapping ones, in rising order of distance, without those that share letters with a closer one."""
    taken: list[int] = []  # starts, sorted; all hits of a query are equally long
    keep = []
    for start, n in zip(rows["start"], rows["len"], strict=True):
        at = bisect.bisect_left(taken, start)
        free = (at == 0 or taken[at - 1] + n <= start) and (at == len(taken) or start + n <= taken[at])
        keep.append(free)
        if free:
            taken.insert(at, start)
    return rows[keep]


def apart(found: DataFrame) -> DataFrame:
    """Windows that share no letter with a closer one, run by run of overlapping windows."""
    w = Window.partitionBy("query_id", "seq_id").orderBy("start")
    new = F.when(F.col("start") - F.lag("start").over(w) < F.col("len"), 0).otherwise(1)
    runs = found.withColumn("__new", new).withColumn("__run", F.sum("__new").over(w)).drop("__new")

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        return _greedy(rows.sort_values(["distance", "start"], kind="stable")).drop(columns="__run")

    return runs.groupBy("query_id", "seq_id", "__run").applyInPandas(one, found.schema)


def _apart(index: BoxIndex, queries: list[Query], coefs: int | None, verifier: str) -> DataFrame:
    """The radius grows until k windows stand apart: all closer ones are known by then."""
    left, parts = list(queries), []
    while left:
        found = settle(apart(range_search(index, left, "window", coefs=coefs, verifier=verifier)))
        n = {r["query_id"]: r["n"] for r in found.groupBy("query_id").agg(F.count("*").alias("n")).collect()}  # one row a query
        done = [x for x in left if n.get(x.query_id, 0) >= x.k or x.radius >= len(x.q)]
        if done:
            parts.append(top_k(found.where(F.col("query_id").isin([x.query_id for x in done])), done))
        ids = {x.query_id for x in done}
        left = [Query(x.query_id, x.q, min(len(x.q), 2 * x.radius + 1), x.k) for x in left if x.query_id not in ids]
    return reduce(DataFrame.unionByName, parts)


def _iterated(cells: DataFrame, index: BoxIndex, queries: list[Query], verifier: str = "auto") -> DataFrame:
    """Cells verified in rising order of bound, in growing batches, until no cell can matter."""
    spark = cells.sparkSession
    every = settle(cells)
    open_ids, best, kept = {x.query_id: x for x in queries}, {x.query_id: [] for x in queries}, []
    passed: dict[str, tuple] = {}
    size, key = 4, F.struct("bound", "seq_id", "cell")
    while open_ids:
        marks = spark.createDataFrame([(i, *passed.get(i, (-1.0, "", -1))) for i in open_ids], "query_id string, b double, s string, c long")
        rest = every.join(F.broadcast(marks), "query_id").where(key > F.struct(F.col("b").alias("bound"), F.col("s").alias("seq_id"), F.col("c").alias("cell"))).drop("b", "s", "c")
        batch = settle(least_k(rest, [Query(i, x.q, None, size) for i, x in open_ids.items()], ["bound", "seq_id", "cell"]).drop("rank"))
        now = [Query(i, x.q, min(x.radius, -best[i][0] if len(best[i]) >= x.k else x.radius), x.k) for i, x in open_ids.items()]
        found = settle(top_k(verify(batch, index, now, verifier=verifier), now).drop("rank"))
        kept.append(found)
        for r in found.select("query_id", "distance").collect():  # at most k rows a query
            heap = best[r["query_id"]]
            heapq.heappush(heap, -r["distance"])
            if len(heap) > open_ids[r["query_id"]].k:
                heapq.heappop(heap)
        last = {r["query_id"]: (r["x"]["bound"], r["x"]["seq_id"], r["x"]["cell"]) for r in batch.groupBy("query_id").agg(F.max(key).alias("x")).collect()}
        passed |= last
        size *= 2
        # a batch's last bound is at most that of the cells behind it
        open_ids = {i: x for i, x in open_ids.items() if i in last and (len(best[i]) < x.k or last[i][0] <= -best[i][0])}
    return reduce(DataFrame.unionByName, kept)


def whole_match(seqs: DataFrame, q: str, r: int, alphabet: Alphabet) -> DataFrame:
    """seq_id, distance of whole strings within ``r`` of ``q``: count bound first, then edit distance."""
    from seqwave.functions.vectors import fd1, freq_vector

    u = F.array(*[F.lit(q.count(c)) for c in alphabet.letters])
    near = seqs.where(F.length("body").between(len(q) - r, len(q) + r)).where(fd1(freq_vector(F.col("body"), alphabet), u) <= r)
    return near.withColumn("distance", F.levenshtein("body", F.lit(q), r)).where("distance >= 0").select("seq_id", "distance")
