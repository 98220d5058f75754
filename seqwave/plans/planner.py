"""Choice between the index and the scan, by what a sample of boxes says.

Samples choose plans only; answers never depend on them.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqwave.operators.baselines import scan_range
from seqwave.operators.index import BoxIndex
from seqwave.operators.range_search import one_per, piece_bounds, range_search
from seqwave.plans.pieces import Query

#: Above this share of kept boxes a scan reads little more and needs no join.
SCAN_SHARE = 0.5


@dataclass(frozen=True)
class Choice:
    plan: str
    kept_share: float
    why: str


def choose(index: BoxIndex, queries: list[Query], sample: float = 0.1) -> Choice:
    """``index`` or ``scan`` for a batch of range queries."""
    long = [x for x in queries if len(x.q) >= 1 << index.min_exp]
    if not long:
        return Choice("scan", 1.0, "all queries are shorter than the smallest window")
    few = index.with_boxes(index.boxes.where(F.pmod(F.xxhash64("seq_id", "box_no"), F.lit(1000)) < int(1000 * sample)))
    total = few.boxes.groupBy("w").agg(F.count("*").alias("n"))
    kept = piece_bounds(few, long).groupBy("query_id", "piece_no", "w").agg(F.count("*").alias("k"))
    share = kept.join(total, "w").groupBy("query_id").agg(F.min(F.col("k") / F.col("n")).alias("s")).agg(F.sum("s")).first()[0] or 0.0
    share /= len(long)
    return Choice("scan", share, "most boxes are within the radius") if share > SCAN_SHARE else Choice("index", share, "the boxes prune")


def answer(index: BoxIndex, queries: list[Query], mode: str = "window") -> tuple[DataFrame, Choice]:
    choice = choose(index, queries)
    if choice.plan == "scan":
        found = scan_range(index.chunks, queries, "window" if mode == "window" else "all")
        return found if mode in ("window", "all") else one_per(found, mode), choice
    return range_search(index, queries, mode), choice
