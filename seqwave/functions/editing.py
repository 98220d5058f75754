"""Edit distances and alignments.

Plain edit distance is Spark's ``levenshtein``.  Scripts, weights and alignments need a traceback or a
score table, which no built-in gives: they are Arrow-batched pandas functions over one DP routine.
``myers`` is the bit-parallel distance used by scans and verifiers.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def edit_distance(a: Column, b: Column) -> Column:
    return F.levenshtein(a, b)


def edit_distance_bounded(a: Column, b: Column, most: int) -> Column:
    """-1 above ``most``."""
    return F.levenshtein(a, b, most)


def distance_linear(a: str, b: str) -> int:
    """Two-row dynamic programming: linear space."""
    if len(a) < len(b):
        a, b = b, a
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        diagonal, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            diagonal, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, diagonal + (x != y))
    return row[-1]


def _peq(pattern: str) -> dict[str, int]:
    out: dict[str, int] = {}
    for i, c in enumerate(pattern):
        out[c] = out.get(c, 0) | 1 << i
    return out


def myers(pattern: str, text: str, free_start: bool = False):
    """Bit-parallel distances of ``pattern`` to every prefix of ``text`` (or, free_start, to the best
    substring ending there): a list with one number for each end position 0..n."""
    m = len(pattern)
    if not m:
        return [0] * (len(text) + 1) if free_start else list(range(len(text) + 1))
    peq, full, high = _peq(pattern), (1 << m) - 1, 1 << (m - 1)
    up, down, score = full, 0, m
    out = [m]
    for c in text:
        eq = peq.get(c, 0)
        d0 = (((eq & up) + up) ^ up) | eq | down
        hp, hn = down | ~(d0 | up) & full, up & d0
        if hp & high:
            score += 1
        elif hn & high:
            score -= 1
        hp = hp << 1 | (0 if free_start else 1)
        up, down = (hn << 1 | ~(d0 | hp)) & full, hp & d0 & full
        out.append(score)
    return out


def codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def column_distances(pattern: str, text: str, free_start: bool = False) -> list[int]:
    """The same as ``myers`` by columns of dynamic programming, each one a few vector steps.

    Deletions run down a column: their running minimum is that of the values less their row.
    """
    p, rows = codes(pattern), np.arange(len(pattern) + 1)
    column, out = rows.copy(), [len(pattern)]
    for e, c in enumerate(codes(text).tolist(), 1):
        new = np.minimum(column + 1, np.concatenate([[0 if free_start else e], column[:-1] + (p != c)]))
        new[0] = 0 if free_start else e
        column = np.minimum.accumulate(new - rows) + rows
        out.append(int(column[-1]))
    return out


def pair_scores(a: str, b: str, table: dict[tuple[str, str], float] | None, match: float, mismatch: float) -> np.ndarray:
    """The score of every letter of ``a`` with every letter of ``b``: ``table`` first, else match or mismatch."""
    out = np.where(codes(a)[:, None] == codes(b)[None, :], float(match), float(mismatch))
    for (x, y), v in (table or {}).items():
        out[np.ix_(codes(a) == ord(x), codes(b) == ord(y))] = v
    return out


def _table(w_ins: float, w_del: float, pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Costs and moves (0 match or replace, 1 delete, 2 insert; ties in this order), a row at a time.

    Inserts run along a row: their running minimum is that of the values less what the way there costs.
    """
    n, m = pairs.shape
    way = np.arange(m + 1) * w_ins
    cost, move = np.zeros((n + 1, m + 1)), np.zeros((n + 1, m + 1), np.int8)
    cost[0], move[0, 1:], move[1:, 0] = way, 2, 1
    for i in range(1, n + 1):
        over, down = cost[i - 1, :-1] + pairs[i - 1], cost[i - 1, 1:] + w_del
        own = np.concatenate([[i * w_del], np.minimum(over, down)])
        along = np.minimum.accumulate(own - way) + way
        inserted = along[1:] < own[1:] - 1e-9
        cost[i] = np.where(along < own - 1e-9, along, own)
        move[i, 1:] = np.where(inserted, 2, np.where(over <= down, 0, 1))
    return cost, move


def _trace(a: str, b: str, move: np.ndarray) -> tuple[str, str, str]:
    top, ops, bottom, i, j = [], [], [], len(a), len(b)
    while i or j:
        k = move[i, j]
        if k == 0:
            i, j = i - 1, j - 1
            top.append(a[i]), bottom.append(b[j]), ops.append(" " if a[i] == b[j] else "R")
        elif k == 1:
            i -= 1
            top.append(a[i]), bottom.append("-"), ops.append("D")
        else:
            j -= 1
            top.append("-"), bottom.append(b[j]), ops.append("I")
    return "".join(reversed(top)), "".join(reversed(ops)), "".join(reversed(bottom))


def edit_script():
    """A function of two columns: struct(top, ops, bottom, cost), gaps as dashes."""

    @F.pandas_udf("struct<top:string,ops:string,bottom:string,cost:int>")
    def run(a: pd.Series, b: pd.Series) -> pd.DataFrame:
        rows = []
        for x, y in zip(a, b, strict=True):
            cost, move = _table(1, 1, pair_scores(x, y, None, 0, 1))
            rows.append((*_trace(x, y, move), int(cost[-1, -1])))
        return pd.DataFrame(rows, columns=["top", "ops", "bottom", "cost"])

    return run


def weighted_edit_distance(w_ins: float = 1.0, w_del: float = 1.0, replace: dict[tuple[str, str], float] | None = None):
    """A function of two columns; character pairs not in ``replace`` cost 1, equal ones 0."""

    @F.pandas_udf("double")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([float(_table(w_ins, w_del, pair_scores(x, y, replace, 0, 1))[0][-1, -1]) for x, y in zip(a, b, strict=True)])

    return run


def global_alignment(match: float = 0.0, mismatch: float = -1.0, gap: float = -1.0, scores: dict[tuple[str, str], float] | None = None):
    """The highest-valued alignment of two columns: struct(top, ops, bottom, score); ``scores``: of single letter pairs."""

    @F.pandas_udf("struct<top:string,ops:string,bottom:string,score:double>")
    def run(a: pd.Series, b: pd.Series) -> pd.DataFrame:
        rows = []
        for x, y in zip(a, b, strict=True):
            cost, move = _table(-gap, -gap, -pair_scores(x, y, scores, match, mismatch))
            rows.append((*_trace(x, y, move), float(-cost[-1, -1])))
        return pd.DataFrame(rows, columns=["top", "ops", "bottom", "score"])

    return run


def best_local(a: str, b: str, match: float, mismatch: float, gap: float, scores: dict[tuple[str, str], float] | None = None) -> tuple[float, int, int, int, int]:
    """Score and bounds (0-based, end exclusive) of the highest-valued pair of substrings."""
    pairs = pair_scores(a, b, scores, match, mismatch)
    row, best = [(0.0, 0, 0)] * (len(b) + 1), (0.0, 0, 0, 0, 0)
    for i in range(1, len(a) + 1):
        diagonal, row = row, [(0.0, i, 0)] + [(0.0, 0, 0)] * len(b)
        for j in range(1, len(b) + 1):
            p, q, r = diagonal[j - 1], diagonal[j], row[j - 1]
            if not p[0]:
                p = (0.0, i - 1, j - 1)
            row[j] = max((p[0] + float(pairs[i - 1, j - 1]), *p[1:]), (q[0] + gap, *q[1:]), (r[0] + gap, *r[1:]), (0.0, i, j), key=lambda z: z[0])
            if row[j][0] > best[0]:
                best = (row[j][0], row[j][1], i, row[j][2], j)
    return best


def affine_alignment_score(a: str, b: str, match: float, mismatch: float, start: float, extend: float) -> float:
    """Global alignment value with affine gaps (``start`` for the first, ``extend`` for each letter)."""
    low, n = float("-inf"), len(b)
    at = np.arange(n + 1)
    pairs = pair_scores(a, b, None, match, mismatch)
    m, y, x = (np.full(n + 1, low) for _ in range(3))
    m[0], y[1:] = 0.0, start + extend * at[1:]
    for i in range(1, len(a) + 1):
        best = np.maximum(np.maximum(m, x), y)
        new_x = np.maximum(np.maximum(m, y) + start + extend, x + extend)
        new_x[0] = start + extend * i
        new_m = np.concatenate([[low], best[:-1] + pairs[i - 1]])
        # a gap along the row opens behind a letter or the other gap, and is extended from there
        opened = np.concatenate([[low], (np.maximum(new_m, new_x) + start + extend)[:-1]])
        y = np.maximum.accumulate(opened - extend * at) + extend * at
        m, x = new_m, new_x
    return float(max(m[-1], x[-1], y[-1]))


def local_alignment(match: float = 2.0, mismatch: float = -1.0, gap: float = -1.0, scores: dict[tuple[str, str], float] | None = None):
    @F.pandas_udf("struct<score:double,a_from:int,a_to:int,b_from:int,b_to:int>")
    def run(a: pd.Series, b: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([best_local(x, y, match, mismatch, gap, scores) for x, y in zip(a, b, strict=True)], columns=["score", "a_from", "a_to", "b_from", "b_to"])

    return run


def affine_gap_alignment(match: float = 1.0, mismatch: float = -1.0, start: float = -2.0, extend: float = -0.5):
    @F.pandas_udf("double")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([affine_alignment_score(x, y, match, mismatch, start, extend) for x, y in zip(a, b, strict=True)])

    return run
