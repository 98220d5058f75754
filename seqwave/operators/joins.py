"""Similarity join of strings within an edit distance: pieces propose, distances decide."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqwave.functions.editing import codes
from seqwave.plans.settling import settle


def similar_strings(strings: DataFrame, r: int) -> DataFrame:
    """x, y, distance of all pairs of distinct strings (column ``s``, x < y) within ``r`` edits.

    A string is cut into ``r + 1`` pieces.  Going over them from the left, edits are as many as pieces at the last place
    where they are not fewer: the piece behind it is whole, with as many edits before it as pieces (its number), and at most
    ``r`` less these behind it.  So a piece can only stand at the few places that both of these shifts allow.  A string's
    pieces are sent once, each with its number and the length of its string; strings that are longer, or as long and
    behind it, ask for their substrings at those places (an equi-join on number, length and text).  Distances are
    taken before pairs that met at several pieces are made one, so only near pairs are moved.
    """
    n, k = F.length("s"), r + 1
    cut = lambda size, i: F.floor(size * i / k).cast("int")
    number = F.explode(F.sequence(F.lit(0), F.lit(r))).alias("no")
    sent = strings.select(F.col("s").alias("x"), n.alias("size"), number, F.col("s"))
    sent = sent.select("x", "size", "no", F.substring("s", cut(F.col("size"), F.col("no")) + 1, cut(F.col("size"), F.col("no") + 1) - cut(F.col("size"), F.col("no"))).alias("piece"))
    asked = strings.select(F.col("s").alias("y"), "s", n.alias("n"), F.explode(F.sequence(F.greatest(n - r, F.lit(0)), n)).alias("size"))
    asked = asked.select("y", "s", "n", "size", number)
    lo, hi = cut(F.col("size"), F.col("no")), cut(F.col("size"), F.col("no") + 1)
    far, behind = F.col("n") - F.col("size"), F.lit(r) - F.col("no")
    least = F.greatest(F.lit(0), lo - F.col("no"), lo + far - behind)
    most = F.least(F.col("n") - (hi - lo), lo + F.col("no"), lo + far + behind)
    at = F.when(least <= most, F.array_distinct(F.transform(F.sequence(least, F.greatest(least, most)), lambda i: F.substring(F.col("s"), i + 1, hi - lo))))
    asked = asked.select("y", "n", "size", "no", F.explode(at).alias("piece"))
    met = sent.join(asked, ["size", "no", "piece"]).where((F.col("size") < F.col("n")) | (F.col("x") < F.col("y")))
    near = met.select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"), F.levenshtein("x", "y", r).alias("distance")).where("distance >= 0")
    return near.distinct()


#: Strings under this length are joined by their whole pieces, longer ones by landmarks of their pieces.
SHORT = 256
#: Letters of a landmark.
GRAM = 32
_WORD, _BASE, _MIX = (1 << 64) - 1, 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
MARKS = "id binary, n int, sent array<long>, asked array<long>, sketch array<long>"
#: Words of 64 bits in a sketch.
SKETCH = 4


def _sketch(s: str) -> list[int]:
    """Whether each of 64 * ``SKETCH`` groups of neighbouring two letters is odd in number: an edit turns four bits at most."""
    c = codes(s).astype(np.uint64)
    group = ((c[:-1] * np.uint64(0x10FFFF) + c[1:]) * np.uint64(_MIX)) >> np.uint64(40)
    odd = np.bincount((group % np.uint64(64 * SKETCH)).astype(np.int64), minlength=64 * SKETCH) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64).tolist()


class _Grams:
    """A number for each substring of ``GRAM`` letters: equal ones have equal numbers, wherever they stand."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def __call__(self, s: str) -> np.ndarray:
        n = len(s)
        if len(self.up) < n:
            self.up, self.down = (np.cumprod(np.append(np.uint64(1), np.full(2 * n, x, np.uint64)), dtype=np.uint64) for x in (_BASE, pow(_BASE, -1, 1 << 64)))
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum((codes(s).astype(np.uint64) + np.uint64(1)) * self.up[:n], out=sums[1:])
        out = (sums[GRAM:] - sums[:-GRAM]) * self.down[: n - GRAM + 1]
        out = (out ^ (out >> np.uint64(32))) * np.uint64(_MIX)
        return out ^ (out >> np.uint64(29))


def _marks(grams: np.ndarray, n: int, r: int) -> tuple[list[int], list[int]]:
    """Keys of the landmarks that a string of ``n`` letters sends, and of those that it asks for."""
    k = r + 1

    def key(least: int, band: int, no: int) -> int:
        x = (least ^ (band * k + no) * _BASE) & _WORD
        return x - (1 << 64) if x >> 63 else x

    band = n // k
    starts = band - GRAM + 1  # of landmarks in a piece
    sent = [key(int(grams[no * band : no * band + starts].min()), band, no) for no in range(k)]
    asked = set()
    for band in range((n - r) // k, n // k + 1):
        starts = band - GRAM + 1
        # how much shorter the other string can be
        near, far = max(0, n - band * k - r), min(r, n - band * k)
        for no in range(k):
            lo = max(0, no * band + max(-no, near - (r - no)))
            hi = min(n - band, no * band + min(no, far + r - no))
            if lo > hi:
                continue
            each = grams[lo : hi + starts]
            at = int(each.argmin())
            if hi - lo <= at < starts:  # in the piece, whichever place it has
                asked.add(key(int(each[at]), band, no))
            else:
                asked |= {key(int(each[i : i + starts].min()), band, no) for i in range(hi - lo + 1)}
    return sent, sorted(asked)


def _marker(r: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        numbers = _Grams()
        for b in batches:
            for first in range(0, b.num_rows, 256):
                part = b.slice(first, 256)
                sizes, sent, asked, sketches = [], [], [], []
                for s in part.column("s").to_pylist():
                    x, y = _marks(numbers(s), len(s), r)
                    sizes.append(len(s))
                    sent.append(x)
                    asked.append(y)
                    sketches.append(_sketch(s))
                kinds = (pa.int32(), *[pa.list_(pa.int64())] * 3)
                yield pa.RecordBatch.from_arrays([part.column("id"), *(pa.array(v, t) for v, t in zip((sizes, sent, asked, sketches), kinds, strict=True))], names=["id", "n", "sent", "asked", "sketch"])

    return run


#: Digests up to this number are sent to the texts; more of them are joined by a shuffle.
DIGESTS_SENT = 200_000


def similar_texts(texts: DataFrame, r: int) -> DataFrame:
    """``similar_strings`` of texts (column ``s``, equal ones count once) of any length; ``r`` is 6 at most.

    A long text is known by its digest and sends one number for each piece: the least of all numbers of ``GRAM`` letters in it, its
    landmark.  A piece that is left whole has the same landmark in the other text, at one of the places that
    ``similar_strings`` names; a text asks for the landmarks of all of these places, which are one or two.  Pieces are
    those of the shortest text in a band of ``r + 1`` lengths; what is left at the end counts as behind them.  Pairs whose
    sketches differ by more bits than ``r`` edits turn are not proposed.  Texts move only if their digest is in a
    proposed pair, and distances decide.
    """
    if r > SHORT // (GRAM + 1) - 1:
        raise ValueError(f"texts are joined within {SHORT // (GRAM + 1) - 1} edits at most")
    n = F.length("s")
    short = similar_strings(texts.where(n < SHORT).select("s").distinct(), r)
    long = texts.where(n >= SHORT - r).select(F.unhex(F.md5("s")).alias("id"), "s")
    marks = settle(long.mapInArrow(_marker(r), MARKS).dropDuplicates(["id"]))
    bits = lambda v: [F.col("sketch")[i].alias(f"{v}{i}") for i in range(SKETCH)]
    sent = marks.select(F.col("id").alias("x"), F.col("n").alias("size"), *bits("u"), F.explode("sent").alias("mark"))
    asked = marks.where(F.col("n") >= SHORT).select(F.col("id").alias("y"), "n", *bits("v"), F.explode("asked").alias("mark"))
    turned = reduce(lambda x, y: x + y, [F.bit_count(F.col(f"u{i}").bitwiseXOR(F.col(f"v{i}"))) for i in range(SKETCH)])
    met = sent.join(asked, "mark").where((F.col("n") - F.col("size")).between(0, r) & ((F.col("size") < F.col("n")) | (F.col("x") < F.col("y"))) & (turned <= 4 * r))
    pairs = settle(met.select("x", "y").distinct())
    ids = pairs.select(F.explode(F.array("x", "y")).alias("id")).distinct()
    few = ids.limit(DIGESTS_SENT + 1).count() <= DIGESTS_SENT
    held = long.join(F.broadcast(ids) if few else ids, "id", "left_semi").dropDuplicates(["id"])
    a, b = held.select(F.col("id").alias("x"), F.col("s").alias("a")), held.select(F.col("id").alias("y"), F.col("s").alias("b"))
    far = pairs.join(a, "x").join(b, "y").select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y"), F.levenshtein("a", "b", r).alias("distance"))
    return short.unionByName(far.where("distance >= 0"))
