"""Quality classifier: random Fourier features of document statistics, ridge scores, isotonic calibration.

Statistics of each text are standardised, mapped to ``FEATURES`` cosine features that approximate a
Gaussian kernel, and fitted to labels by ridge regression; partitions sum their parts of the normal
equations cell by cell, so only one matrix of fixed size reaches the driver.  The scores of labelled
rows, counted in bins, are calibrated by isotonic regression.

Defined cases: null text counts as empty and is scored like any text; repeated rows score alike; a
label given twice counts as its mean; the fit takes at most ``LABELLED_MOST`` labelled rows, those in the
lowest equal bins of their id's hash that fit as a whole; without usable labels every score is 0.5; an empty table gives
an empty result.  ``score`` ignores extra columns, ``keep_good`` keeps all columns as they are.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqwave.llm.common import settle, shared_weights, slices, texts_of
from seqwave.llm.quality_rules import CLOSERS, FUNCTION_WORDS, LOWER, SYMBOLS, UPPER, repeat_words

STATISTICS = 16
FEATURES = 128
BINS = 1024
LABELLED_MOST = 200_000
BIN_BITS = 6
DIGITS = b"0123456789"
PUNCTUATION = b".,;:?'\"()-"
_rng = np.random.default_rng(20240117)
_W = _rng.standard_normal((STATISTICS, FEATURES)) / math.sqrt(STATISTICS)
_PHASE = _rng.uniform(0, 2 * math.pi, FEATURES)


def statistics(text: str) -> list[float]:
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    n, size = len(words), max(1, len(raw))
    if not n:
        return [0.0] * (STATISTICS - 1) + [float(size > 1)]
    share = lambda chars: (size - len(raw.translate(None, chars))) / size
    lines = [x for x in raw.split(b"\n") if x.split(None, 1)]
    upper, lower = share(UPPER), share(LOWER)
    distinct = len(set(words))
    return [
        math.log1p(n),
        math.log1p(sum(map(len, words)) / n),
        math.log1p(20 * share(SYMBOLS)),
        upper / (upper + lower) if upper + lower else 0.0,
        math.log1p(20 * share(DIGITS)),
        share(PUNCTUATION),
        math.log1p(20 * share(b"!")),
        math.log1p(20 * share(b"|")),
        1 - len(set(lines)) / len(lines),
        repeat_words(words) / n,
        sum(w.lower() in FUNCTION_WORDS for w in words) / n,
        math.log(distinct) / math.log(n) if n > 1 else 1.0,
        sum(a == b for a, b in zip(words, words[1:], strict=False)) / n,
        sum(x.rstrip().endswith(CLOSERS) for x in lines) / len(lines),
        math.log1p(n / len(lines)),
        max(map(len, words)) / size,
    ]


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for part in slices(whole):
            rows = [np.array(statistics(t), np.float32).tobytes() for t in texts_of(part).to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(rows, pa.binary())], names=["doc_id", "x"])


def lifted(x: np.ndarray, mean: np.ndarray, scale: np.ndarray) -> np.ndarray:
    z = np.clip((x - mean) / scale, -5, 5)
    return np.hstack([np.ones((len(x), 1)), np.cos(z @ _W + _PHASE) * math.sqrt(2 / FEATURES), z])


def _matrix(column: pa.Array) -> np.ndarray:
    return np.array([np.frombuffer(b, np.float32) for b in column.to_pylist()], np.float64).reshape(-1, STATISTICS)


def _summed(make):
    """A partition function that adds up ``make(x, y)`` and returns its cells."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for b in batches:
            if b.num_rows:
                part = make(_matrix(b.column("x")), b.column("y").to_numpy())
                total = part if total is None else total + part
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total), dtype=np.int64)), pa.array(total)], names=["cell", "value"])

    return run


def _cells(rows: DataFrame, make) -> np.ndarray:
    got = rows.mapInArrow(_summed(make), "cell long, value double").groupBy("cell").agg(F.sum("value").alias("value")).collect()
    out = np.zeros(len(got))
    for r in got:
        out[r["cell"]] = r["value"]
    return out


class Model:
    """Standardisation, ridge weights and calibrated bin values: a few kilobytes."""

    def __init__(self, mean=None, scale=None, weights=None, levels=None):
        self.mean, self.scale, self.weights, self.levels = mean, scale, weights, levels

    def raw(self, x: np.ndarray) -> np.ndarray:
        return lifted(x, self.mean, self.scale) @ self.weights

    def scores(self, x: np.ndarray) -> np.ndarray:
        if self.weights is None or not len(x):
            return np.full(len(x), 0.5)
        raw = self.raw(x)
        level = np.interp(np.clip((raw + 0.5) / 2, 0, 1) * BINS, np.arange(BINS) + 0.5, self.levels)
        return np.clip(0.999 * level + 0.001 / (1 + np.exp(-4 * (raw - 0.5))), 0, 1)


def bins(raw: np.ndarray) -> np.ndarray:
    return np.minimum((np.clip((raw + 0.5) / 2, 0, 1) * BINS).astype(np.int64), BINS - 1)


def held_out(doc_id: Column, folds: int, remainder: int) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == remainder, F.lit(False))


def measure(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "text").mapInArrow(_measured, "doc_id long, x binary")


def known_labels(labels: DataFrame, target: str) -> DataFrame:
    """doc_id, y of the labels that may be learned from (crc32 of the id mod 3 is not 1), a bounded number.

    The hashes fall into so many bins that about 2**``BIN_BITS`` of them make ``LABELLED_MOST`` rows; twice as many
    are counted, and the lowest that fit are kept.  No task sorts or holds all labelled rows.
    """
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(target).cast("double").alias("y")).where("y is not null and doc_id is not null")
    known = settle(known.where(~held_out(F.col("doc_id"), 3, 1)).groupBy("doc_id").agg(F.avg("y").alias("y")))
    over = known.count() / max(1, LABELLED_MOST)
    bits = BIN_BITS + math.ceil(math.log2(max(1.0, over)))
    binned = known.withColumn("bin", F.shiftrightunsigned(F.xxhash64("doc_id"), 64 - bits)).where(F.col("bin") < 2 << BIN_BITS)
    last, taken = -1, 0
    for r in sorted(binned.groupBy("bin").agg(F.count("*").alias("n")).collect()):  # 2 << BIN_BITS rows at most
        taken += r["n"]
        if taken <= LABELLED_MOST:
            last = r["bin"]
    return F.broadcast(binned.where(F.col("bin") <= last).select("doc_id", "y"))


def fit(stats: DataFrame, known: DataFrame, ridge: float = 1e-3) -> Model:
    """Fit on the rows of ``stats`` that have a known label."""
    rows = settle(stats.join(known, "doc_id").select("x", "y"))
    d = STATISTICS
    moments = _cells(rows, lambda x, y: np.concatenate([[float(len(x))], x.sum(0), (x * x).sum(0)]))
    if not len(moments) or moments[0] < 2:
        return Model()
    n = moments[0]
    mean = moments[1 : d + 1] / n
    scale = np.sqrt(np.maximum(moments[d + 1 :] / n - mean**2, 1e-6))
    k = 1 + FEATURES + d
    upper = np.triu_indices(k)

    def equations(x, y):
        z = lifted(x, mean, scale)
        return np.concatenate([(z.T @ z)[upper], z.T @ y])

    cells = _cells(rows, equations)
    gram = np.zeros((k, k))
    gram[upper] = cells[:-k]
    gram = gram + np.triu(gram, 1).T
    weights = np.linalg.solve(gram + ridge * n * np.diag([1e-6] + [1.0] * (k - 1)), cells[-k:])
    model = Model(mean, scale, weights)

    def histogram(x, y):
        b = bins(model.raw(x))
        return np.concatenate([np.bincount(b, minlength=BINS), np.bincount(b, y, minlength=BINS)]).astype(float)

    counted = _cells(rows, histogram)
    model.levels = shared_weights(counted[:BINS], counted[BINS:])
    return model


def _scorer(model: Model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = model.scores(_matrix(b.column("x")))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return run


def _filter(model: Model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for part in slices(whole):
                x = np.array([statistics(t) for t in texts_of(part).to_pylist()], np.float32).astype(np.float64)
                yield part.filter(pa.array(model.scores(x.reshape(-1, STATISTICS)) >= 0.5))

    return run


def score(docs: DataFrame, labels: DataFrame, target: str = "quality") -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    stats = settle(measure(docs))
    model = fit(stats, known_labels(labels, target))
    scored = stats.mapInArrow(_scorer(model), "doc_id long, score double, predicted int")
    return scored.select("doc_id", held_out(F.col("doc_id"), 3, 1).alias("held_out"), "score", "predicted")


def keep_good(docs: DataFrame, labels: DataFrame, target: str = "quality") -> DataFrame:
    """The rows of ``docs`` whose score is at least 0.5, with all their columns."""
    known = known_labels(labels, target)
    asked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(known.select("doc_id"), "doc_id", "left_semi")
    model = fit(measure(asked), known)
    return docs.mapInArrow(_filter(model), docs.schema)
