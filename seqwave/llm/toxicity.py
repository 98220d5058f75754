"""Toxicity by compression distance.

Two zstandard dictionaries are trained, on windows of ordinary and of toxic text.  A window is one
lower-cased word with a space on either side, in a frame of fixed text (``LEAD``, which both
dictionaries end in, and ``TAIL``, which none holds), without which zstandard would store so short an
input as it is.  Both dictionaries hold the same ordinary content at the same distance, so that only what
matches toxic training text makes a difference.  A window gives two compression distances: its *gain*,
the bytes that it saves with the toxic dictionary, and its *rest*, the bytes that the toxic dictionary
does not explain.  A small gain with no rest (a short window that the dictionary holds whole) says more
than the same gain with a rest, so both make up the window's *cell*.

How often each cell occurs among toxic and among ordinary training windows gives its evidence: the
log likelihood ratio of a text with a small share of toxic windows (the likeliest of
``TOXIC_SHARES``) to one without, summed over the distinct windows of a text.  The evidence is
calibrated to a probability by isotonic regression, which also sets the threshold, on *cross-fitted*
rows: each of ``FOLDS`` folds of the labelled sample is weighed with dictionaries and evidence trained on
the other folds, so no text calibrates a dictionary that was trained on it.

Training samples are bounded (``TOXIC_MOST`` and ``ORDINARY_MOST`` labelled documents, those with the
smallest hash of their id; near copies among them count once) and so are the windows that the trainer
sees (``WINDOWS_MOST``, more than the larger dictionary has room for); every window of every text is
scored.  The toxic dictionary is filtered: it is trained on words that are ten times as frequent among
sampled toxic documents as among ordinary ones and occur in at least ``max(3, 0.8 %)`` of the toxic ones.
Words that pass the first test alone go to neither dictionary and to neither histogram, so a text whose
toxic words are all rarer is not found (README gives the loss).

Defined cases: null text is empty and scores as a text without evidence; null ``doc_id`` and repeated
rows are scored row by row; without usable labels of both classes every score is 0.0; an empty table
gives an empty result; columns other than ``doc_id`` and ``text`` are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqwave.llm.common import settle, shared_weights, slices, split_words, texts_of, word_codes
from seqwave.llm.minhash import shingle_hashes
from seqwave.llm.quality_classifier import held_out

TOXIC_MOST, ORDINARY_MOST = 3000, 6000
WINDOWS_MOST = 20_000
#: Fixed frame of a window, and the compression level: it looks for all matches of three bytes.
LEAD, TAIL = b" the of and to in die der und la de le les que ", bytes(range(128, 140))
COMPRESSION = 12
#: Shares of windows that may be toxic in a toxic text; the likeliest counts.
TOXIC_SHARES = (0.001, 0.003, 0.01, 0.03, 0.1)
#: Gains and rests are counted up to these; a window's cell is ``gain * (REST_MOST + 1) + rest``.
GAIN_MOST, REST_MOST = 7, 7
CELLS = (GAIN_MOST + 1) * (REST_MOST + 1)
LEVELS, EVIDENCE_LEAST = 128, -8
COPY_KEYS = 4
FOLDS = 3


def framed(words: list[str]) -> list[bytes]:
    return [LEAD + w.encode("utf-8", "surrogatepass") + b" " + TAIL for w in words]


def trained(windows: list[str], counts: list[int], size: int) -> bytes:
    """Content of a dictionary trained on windows, each as often as it was counted (scaled down)."""
    scale = max(1.0, sum(counts) / 60_000)
    samples = [f" {w} ".encode("utf-8", "surrogatepass") * 3 for w, c in zip(windows, counts, strict=True) for _ in range(max(1, round(c / scale)))]
    try:
        content = zstandard.train_dictionary(size, samples).as_bytes()
    except (zstandard.ZstdError, ValueError):
        content = b""  # too few samples for the trainer
    # room that the trainer left goes to the windows it left out, the most frequent nearest
    seen, rest, room = content, [], size - len(content)
    for w in windows:
        x = f" {w} ".encode("utf-8", "surrogatepass")
        if len(x) <= room and x not in seen:
            rest.append(x)
            room -= len(x)
    return b"".join(reversed(rest)) + content


class Dictionaries:
    """Ordinary content, then toxic content or as many bytes that match nothing, then ``LEAD``.

    So ordinary content lies at the same distance in both and costs the same.
    """

    def __init__(self, ordinary: bytes, toxic: bytes):
        filler = np.random.default_rng(11).integers(0xF8, 0x100, len(toxic)).astype(np.uint8).tobytes()  # never in UTF-8
        self.ordinary = ordinary + filler + LEAD
        self.toxic = ordinary + toxic + LEAD

    def sizes(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Compressed bytes of each word's window with the ordinary and with the toxic dictionary."""
        windows, size = framed(words), []
        for content in (self.ordinary, self.toxic):
            given = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            made = zstandard.ZstdCompressor(level=COMPRESSION, dict_data=given, write_content_size=False, write_dict_id=False).multi_compress_to_buffer(windows, threads=1)
            size.append(np.fromiter((len(made[i]) for i in range(len(made))), np.int64, len(made)))
        return size[0], size[1]

    def cells(self, words: list[str]) -> np.ndarray:
        """Gain and rest of each word's window as one number; the rest is counted from an empty window's bytes."""
        if not words:
            return np.zeros(0, np.int64)
        ordinary, toxic = self.sizes([*words, ""])
        gain, rest = np.clip(ordinary - toxic, 0, GAIN_MOST), np.clip(toxic - toxic[-1], 0, REST_MOST)
        return (gain * (REST_MOST + 1) + rest)[:-1]


def summed_evidence(weights: np.ndarray, cell: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """The evidence of each text (its cells lie between two offsets) for the likeliest share of toxic windows."""
    best = np.full(len(offsets) - 1, -np.inf)
    for row in weights:
        sums = np.concatenate([[0.0], np.cumsum(row[cell])])
        best = np.maximum(best, sums[offsets[1:]] - sums[offsets[:-1]])
    return best


def batch_evidence(dictionaries: Dictionaries, weights: np.ndarray, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Windows and evidence of each text; equal windows of a batch are compressed once, and count once in a text."""
    flat, offsets = split_words(texts)
    words, code = word_codes(pc.utf8_lower(flat))
    cell = dictionaries.cells(words.to_pylist())
    n = max(1, len(words))
    own = np.unique(np.repeat(np.arange(len(offsets) - 1), np.diff(offsets)) * n + code)
    return np.diff(offsets), summed_evidence(weights, cell[own % n], np.searchsorted(own, np.arange(len(offsets)) * n))


def _weigher(dictionaries: Dictionaries, weights: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for part in slices(whole, most=12 << 20):
                n, evidence = batch_evidence(dictionaries, weights, texts_of(part))
                yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(n), pa.array(evidence)], names=["doc_id", "n", "evidence"])

    return run


def _sampled_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Distinct windows of each sampled document, and keys that near copies share."""
    for whole in batches:
        for part in slices(whole):
            texts = texts_of(part)
            flat, offsets = split_words(texts)
            words = pc.utf8_lower(flat).to_pylist()
            own = [sorted(set(words[a:b])) for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
            sets = shingle_hashes(texts, 4)
            salts = np.random.default_rng(7).integers(1, 1 << 62, COPY_KEYS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
            keys = [[int((s * a).min().view(np.int64)) if len(s) else 0 for a in salts] for s in sets]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").cast(pa.int64()), part.column("toxic").cast(pa.int32()), pa.array(keys, pa.list_(pa.int64())), pa.array(own, pa.list_(pa.string()))],
                names=["doc_id", "toxic", "keys", "words"],
            )


def _sample(docs: DataFrame, known: DataFrame) -> DataFrame:
    pick = lambda y, n: known.where(F.col("toxic") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    ids = F.broadcast(pick(1, TOXIC_MOST).unionByName(pick(0, ORDINARY_MOST)))  # bounded by the two limits
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(ids, "doc_id")
    seen = settle(texts.mapInArrow(_sampled_words, "doc_id long, toxic int, keys array<long>, words array<string>"))
    for k in range(COPY_KEYS):  # a near copy shares each key with probability equal to its similarity
        first = seen.groupBy(F.col("toxic").alias("t"), F.col("keys")[k].alias("key")).agg(F.min("doc_id").alias("d"))
        seen = seen.join(first.select(F.col("d").alias("doc_id")).distinct(), "doc_id", "left_semi")
    return settle(seen)


def fit(seen: DataFrame) -> tuple[Dictionaries, np.ndarray] | None:
    """Dictionaries and the evidence of each cell from sampled documents; None if a class has no sample."""
    n = {r["toxic"]: r["n"] for r in seen.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if not n.get(1) or not n.get(0):
        return None
    words = seen.select("toxic", F.explode("words").alias("w")).groupBy("w").agg(F.sum("toxic").alias("bad"), F.sum(1 - F.col("toxic")).alias("fine"))
    words = settle(words)
    rate = F.col("bad") / n[1] >= 10 * (F.col("fine") + 1) / n[0]
    least = max(3, round(0.008 * n[1]))
    bad = words.where((F.col("bad") >= least) & rate).orderBy(F.desc("bad"), "w").limit(WINDOWS_MOST).collect()
    fine = words.where(~rate).orderBy(F.desc("fine"), "w").limit(WINDOWS_MOST).collect()
    if not bad:
        return None
    ordinary = trained([r["w"] for r in fine], [r["fine"] for r in fine], 1 << 17)
    toxic = trained([r["w"] for r in bad], [r["bad"] for r in bad], 1 << 13)
    both = Dictionaries(ordinary, toxic)
    # cells of toxic and of ordinary training windows: two histograms of fixed size
    kind = F.when(rate & (F.col("bad") >= least), 1).when(~rate, 0)
    made = words.withColumn("kind", kind).where("kind is not null").mapInArrow(_cell_counter(both), "kind int, cell int, n long").groupBy("kind", "cell").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros((2, CELLS))
    for r in made:
        counts[r["kind"], r["cell"]] = r["n"]
    shares = (counts + 0.5) / (counts + 0.5).sum(axis=1, keepdims=True)
    return both, np.array([np.log1p(t * (shares[1] / shares[0] - 1)) for t in TOXIC_SHARES])


def _cell_counter(both: Dictionaries):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            kind, cell = b.column("kind").to_numpy(), both.cells(b.column("w").to_pylist())
            n = np.where(kind == 1, b.column("bad").to_numpy(), b.column("fine").to_numpy())
            total = np.bincount(kind * CELLS + cell, n, minlength=2 * CELLS).astype(np.int64)
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array((at // CELLS).astype(np.int32)), pa.array((at % CELLS).astype(np.int32)), pa.array(total[at])], names=["kind", "cell", "n"])

    return run


def _sample_weigher(both: Dictionaries, weights: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = b.column("words")
            ends = own.offsets.to_numpy().astype(np.int64)
            cell = both.cells(own.values.slice(ends[0], ends[-1] - ends[0]).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("toxic"), pa.array(summed_evidence(weights, cell, ends - ends[0]))], names=["toxic", "evidence"])

    return run


def level_of(evidence: Column) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(LEVELS - 1), F.floor((evidence - EVIDENCE_LEAST) * 4))).cast("int")


def folds_of(seen: DataFrame) -> list[tuple[DataFrame, DataFrame]]:
    """(documents to train on, documents to weigh) of each fold."""
    fold = F.pmod(F.xxhash64("doc_id", F.lit(1)), F.lit(FOLDS))
    return [(seen.where(fold != k), seen.where(fold == k)) for k in range(FOLDS)]


def calibrated(folds: list[tuple[DataFrame, tuple | None]], known: DataFrame) -> np.ndarray:
    """Probability of each evidence level, from documents weighed by dictionaries that have not seen them.

    The sample holds other shares of the classes than the labels do, so counts are weighted back.
    """
    counts, sums = np.zeros((2, LEVELS)), {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    for left, model in folds:
        if model is None:
            continue
        weighed = left.select("toxic", "words").mapInArrow(_sample_weigher(*model), "toxic int, evidence double")
        for r in weighed.groupBy("toxic", level_of(F.col("evidence")).alias("level")).agg(F.count("*").alias("n")).collect():
            counts[r["toxic"], r["level"]] += r["n"]
    for y in (0, 1):
        counts[y] *= sums.get(y, 0) / max(1.0, counts[y].sum())
    if not counts[1].any():
        return (np.arange(LEVELS) >= -4 * EVIDENCE_LEAST + 8).astype(float)  # too few labels to cross-fit: evidence of two and more
    return shared_weights(counts.sum(axis=0), counts[1])


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted, n_windows, evidence for every row of ``docs``."""
    out = held_out(F.col("doc_id"), 5, 0).alias("held_out")
    known = _known(labels)
    seen = _sample(docs, known)
    folds = folds_of(seen)
    with ThreadPoolExecutor(FOLDS + 1) as pool:  # small jobs and the trainer take turns
        model, *parts = pool.map(fit, [seen, *(train for train, _ in folds)])
    if model is None:
        none = [F.lit(0.0).alias("score"), F.lit(0).alias("predicted"), F.lit(0).cast("long").alias("n_windows"), F.lit(0.0).alias("evidence")]
        return docs.select(F.col("doc_id").cast("long").alias("doc_id")).select("doc_id", out, *none)
    fitted = calibrated([(left, m) for (_, left), m in zip(folds, parts, strict=True)], known)
    table = F.array(*[F.lit(float(x)) for x in np.clip(0.999 * fitted + 0.001 * np.arange(LEVELS) / LEVELS, 0, 1)])
    weighed = docs.select("doc_id", "text").mapInArrow(_weigher(*model), "doc_id long, n long, evidence double")
    scored = weighed.withColumn("score", F.element_at(table, level_of(F.col("evidence")) + 1))
    return scored.select("doc_id", out, "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.col("n").alias("n_windows"), "evidence")


def _known(labels: DataFrame) -> DataFrame:
    """Usable labels, one for each id; held-out rows are left out."""
    given = labels.where("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    return given.where(~held_out(F.col("doc_id"), 5, 0))
