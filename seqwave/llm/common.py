"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from seqwave.plans.settling import settle  # noqa: F401

#: A word is a run of characters other than these (fixed pattern).
WORD = r"[^\x20\x09-\x0D]+"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def small_batches(spark: SparkSession, rows: int = 2000) -> None:
    """Let Arrow batches hold at most ``rows`` rows (a runtime setting; a smaller one is kept).

    A batch of 10,000 long texts takes tens of megabytes several times over: in the JVM's vectors, in the
    stream, and in Python.  Chains of stages in one executor have no such room to spare.
    """
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > rows:
        spark.conf.set(key, rows)


def texts_of(batch: pa.RecordBatch, name: str = "text") -> pa.Array:
    """The text column with nulls as empty strings and 64-bit offsets."""
    return pc.fill_null(batch.column(name).cast(pa.large_string()), "")


def gathered(batches: Iterator[pa.RecordBatch], most: int, name: str = "text") -> Iterator[pa.RecordBatch]:
    """Small batches put together to about ``most`` bytes of text."""
    held: list[pa.RecordBatch] = []
    size = 0
    for b in batches:
        n = pc.sum(pc.binary_length(b.column(name))).as_py() or 0
        if held and size + n > most:
            yield pa.concat_batches(held)
            held, size = [], 0
        held.append(b)
        size += n
    if held:
        yield pa.concat_batches(held)


def slices(batch: pa.RecordBatch, name: str = "text", most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about ``most`` bytes of text (one row at least)."""
    if not batch.num_rows:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(name)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(sizes)
    lo = 0
    while lo < len(sizes):
        limit = (ends[lo - 1] if lo else 0) + most
        hi = max(lo + 1, int(np.searchsorted(ends, limit, side="right")))
        yield batch.slice(lo, hi - lo)
        lo = hi
    give_back()


def give_back() -> None:
    """Hand memory that Python and Arrow no longer use back to the system.

    Python workers are kept between tasks; what they hold on to is missing to the next task's JVM.
    """
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # not glibc


def split_words(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Words of each text: the flat words and, per text, the offset of its first word.

    The ASCII splitter leaves empty strings at the ends of padded texts; they are dropped.
    """
    lists = pc.ascii_split_whitespace(texts)
    flat, offsets = lists.values, lists.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
    flat = flat.slice(offsets[0], offsets[-1] - offsets[0])
    offsets = offsets - offsets[0]
    full = pc.greater(pc.binary_length(flat), 0).to_numpy(zero_copy_only=False)
    if not full.all():
        before = np.concatenate([[0], np.cumsum(full)])
        flat, offsets = flat.filter(pa.array(full)), before[offsets]
    return flat, offsets


def word_codes(flat: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Distinct words and, for each position, the index of its word."""
    coded = flat.dictionary_encode()
    return coded.dictionary, coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)


_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply)."""
    s = np.uint64(33)
    x = x ^ (x >> s)
    x = x * _M1
    x = x ^ (x >> s)
    x = x * _M2
    return x ^ (x >> s)


def shared_weights(counts: np.ndarray, sums: np.ndarray) -> np.ndarray:
    """Isotonic regression by pooling adjacent violators: the fitted rising mean of each bin.

    Empty bins take the value of the last filled bin below (the first filled one at the start).
    """
    blocks: list[list[float]] = []  # weight, sum, number of bins
    for n, s in zip(counts, sums, strict=True):
        blocks.append([float(n), float(s), 1])
        while len(blocks) > 1 and (
            blocks[-1][0] == 0 or blocks[-2][0] == 0 or blocks[-2][1] * blocks[-1][0] >= blocks[-1][1] * blocks[-2][0]
        ):
            n1, s1, k1 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + n1, blocks[-1][1] + s1, blocks[-1][2] + k1]
    return np.concatenate([np.full(int(k), s / n if n else 0.5) for n, s, k in blocks]) if blocks else np.zeros(0)


def reached(marks: list[int], value: Column) -> Column:
    """How many of the rising ``marks`` are not above the value: binary search in a literal array.

    The steps are folded over, so the expression stays small for many marks.
    """
    n = len(marks)
    if not n:
        return F.lit(0)
    table = F.lit(marks).cast("array<long>")
    steps = F.lit([1 << b for b in range(n.bit_length() - 1, -1, -1)]).cast("array<int>")

    def step(low: Column, width: Column) -> Column:
        probe = low + width
        return F.when((probe <= n) & (F.element_at(table, F.least(probe, F.lit(n))) <= value), probe).otherwise(low)

    return F.aggregate(steps, F.lit(0), step)
