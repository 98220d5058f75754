"""Document fingerprints by a randomised edit embedding.

A walk goes over the characters of a text: at step ``j`` it stands on character ``c`` and moves on if
the shared random bit of (``j``, ``c``) is set.  The characters met, step by step, are the embedding.
The same bits serve all texts, so walks over two texts that have drifted apart by an edit meet again
soon, and the Hamming distance of embeddings follows the edit distance.

A fingerprint is a bit sample of the embedding: at shared random steps (``SAMPLES`` of them or half as
many, spread over the walk; the finer sample of a short text holds that of a long one) one byte hashed
from the characters around the walk.  It is written ``scale:hex``.  Likeness is the share of
the common steps on which two fingerprints agree, so 1.0 for equal texts and near 0 for unrelated.
``similar_pairs`` finds similar documents by bands of sampled steps and verifies candidates.

Walks of a batch go in step, as vectors.  Whole texts are walked.  Defined cases: null text counts as
empty; the empty text has the fingerprint ``0:``, like only itself; rows come in ascending order of
(doc_id, hash of the text), null ids first; the last row's next is the first row, also if it is the
only one; repeated rows are rows; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqwave.llm.common import reached, settle, slices, texts_of
from seqwave.llm.components import components

SAMPLES = 128
PERIOD = 4096
STRETCH = 1 << 20
PER_CELL, CELLS_MOST = 1000, 10_000
#: Documents in one side of a block of the exhaustive comparison.
BLOCK = 256
_rng = np.random.default_rng(20240305)
#: Shared bits of (step, character), both taken modulo a table size.
_BITS = _rng.integers(0, 2, (PERIOD, 256), dtype=np.uint8)
_MIX = _rng.integers(0, 1 << 32, 4, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def _priority(steps: np.ndarray) -> np.ndarray:
    """A fixed pseudo-random number in [0, 1) for every step."""
    x = (steps.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    return (x >> np.uint64(11)).astype(np.float64) / float(1 << 53)


_STEPS: dict[int, np.ndarray] = {}


def sampled_steps(scale: int) -> np.ndarray:
    """The sampled steps below ``2 ** scale``, rising; drawn in runs, so long walks take no more memory."""
    if scale not in _STEPS:
        runs = (np.arange(k, min(k + STRETCH, 1 << scale)) for k in range(0, 1 << scale, STRETCH))
        _STEPS[scale] = np.concatenate([x[_priority(x) < SAMPLES / (1 << scale)] for x in runs])
    return _STEPS[scale]


def scale_of(n: int) -> int:
    """The walk over ``n`` characters takes about ``2 * n`` steps."""
    return max(1, math.ceil(math.log2(2 * n))) if n else 0


def fingerprints(texts: list[str]) -> list[str]:
    """Fingerprints of texts, walked together."""
    codes = [np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32) for t in texts]
    n = np.array([len(c) for c in codes], dtype=np.int64)
    scales = np.array([scale_of(int(x)) for x in n])
    out = ["0:"] * len(texts)
    pad = 64
    for scale in sorted(set(scales.tolist()) - {0}):
        # texts of one scale share their sampled steps
        own = np.flatnonzero(scales == scale)
        flat = np.concatenate([np.concatenate([codes[i], np.zeros(pad, np.uint32)]) for i in own])
        chars = (flat ^ (flat >> np.uint32(8))).astype(np.uint8)
        # the byte that a sampled step gives: hashed from this character and its neighbours
        near = flat * _MIX[0] + np.roll(flat, -1) * _MIX[1] + np.roll(flat, 1) * _MIX[2] + np.roll(flat, -2) * _MIX[3]
        near ^= near >> np.uint32(15)
        near = ((near * np.uint32(0x2C1B3C6D)) >> np.uint32(23)).astype(np.uint8)
        begin = np.concatenate([[0], np.cumsum(n[own] + pad)[:-1]])
        # neighbours beyond the ends are none of the text's own
        end = begin + n[own]
        for at in (begin, end - 1, np.maximum(end - 2, begin)):
            near[at] = chars[at]
        rows = walked(chars, near, begin, end, sampled_steps(scale))
        for k, i in enumerate(own):
            out[i] = f"{scale}:{rows[k].tobytes().hex()}"
    return out


def walked(chars: np.ndarray, near: np.ndarray, begin: np.ndarray, end: np.ndarray, steps: np.ndarray) -> np.ndarray:
    """Bytes at the sampled steps of each walk; steps after a walk's end give 0."""
    found = np.zeros((len(begin), len(steps)), dtype=np.uint8)
    live, pos, stop = np.arange(len(begin)), begin.astype(np.int64), end.astype(np.int64)
    done = 0
    # from one sampled step to the next; walks that have ended are left out now and then
    for k, step in enumerate(steps.tolist()):
        while done < step:
            upto = min(step, done + 48)
            for j in range(done, upto):
                pos += _BITS[j % PERIOD].take(chars.take(pos))
            done = upto
            over = pos >= stop
            if over.any():
                go = ~over
                live, pos, stop = live[go], pos[go], stop[go]
            if not len(live):
                return found
        found[live, k] = near.take(pos)
    return found


def likeness(a: str, b: str) -> float:
    """Share of the common sampled steps on which both agree (steps that both lack do not count)."""
    if a == b:
        return 1.0
    (s, x), (t, y) = ((int(h), np.frombuffer(bytes.fromhex(v), np.uint8)) for h, v in (a.split(":"), b.split(":")))
    if not s or not t:
        return 0.0
    if s > t:
        s, t, x, y = t, s, y, x
    wide = sampled_steps(t)
    inside = wide[wide < 1 << s]
    fine = x[np.searchsorted(sampled_steps(s), inside)]
    coarse = y[: len(inside)]
    rest = int((y[len(inside) :] != 0).sum())
    used = ((fine != 0) | (coarse != 0)).sum() + rest
    return float(((fine == coarse) & (fine != 0)).sum() / used) if used else 0.0


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come in order within a cell; a guard (the first row of the next cell) ends each cell."""
    held: list[tuple] = []  # rows whose next is known or to come
    size = 0

    def result(rows: list[tuple]) -> pa.RecordBatch:
        asked = [r for r in rows[:-1] if not r[3]] if len(rows) > 1 else []
        nexts = [rows[k + 1] for k in range(len(rows) - 1) if not rows[k][3]]
        edited = []
        for (_, text, _, _), (_, after, _, _) in zip(asked, nexts, strict=True):
            cut = len(text) // 4
            edited.append(text[: len(text) - cut] + after[:cut])
        prints = fingerprints([r[1] for r in asked] + edited + [r[1] for r in nexts[-1:]])
        k = len(asked)
        # the next of a row is mostly the following asked row
        following = [prints[i + 1] if i + 1 < k and asked[i + 1] is nexts[i] else (prints[2 * k] if i == k - 1 else fingerprints([nexts[i][1]])[0]) for i in range(k)]
        cols = [
            [r[0] for r in asked], [len(r[1]) for r in asked], [hashlib.sha256(e.encode("utf-8", "surrogatepass")).hexdigest() for e in edited],
            prints[:k], prints[k : 2 * k], [likeness(a, b) for a, b in zip(prints[:k], prints[k : 2 * k], strict=True)], [likeness(a, b) for a, b in zip(prints[:k], following, strict=True)],
        ]
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=names)

    for whole in batches:
        for part in slices(whole):
            for row in zip(part.column("doc_id").to_pylist(), texts_of(part).to_pylist(), part.column("cell").to_pylist(), part.column("guard").to_pylist(), strict=True):
                held.append(row)
                size += len(row[1])
                if size > 8 << 20 and len(held) > 1:
                    yield result(held)
                    held, size = held[-1:], len(held[-1][1])
    if len(held) > 1:
        yield result(held)


FIRST = -(1 << 63)


def in_cells(docs: DataFrame) -> DataFrame:
    """Rows dealt to cells of consecutive rows, each with the first row of the next cell as guard.

    Cell borders are quantiles of the ids, at most ``CELLS_MOST``; only those and the first key of each
    cell reach the driver.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    total = rows.count()
    cells = min(CELLS_MOST, -(-total // PER_CELL))
    found = rows.select("doc_id").approxQuantile("doc_id", [k / cells for k in range(1, cells)], 0.25 / cells) if cells > 1 else []
    marks = sorted({int(x) for x in found})
    # an id's cell is how many borders it has reached; null ids come first
    keyed = rows.withColumn("k_id", F.coalesce("doc_id", F.lit(FIRST))).withColumn("k_hash", F.xxhash64("text"))
    cell = reached(marks, F.col("k_id"))
    keyed = keyed.withColumn("cell", cell)
    firsts = sorted((r["cell"], r["key"][0], r["key"][1]) for r in keyed.groupBy("cell").agg(F.min(F.struct("k_id", "k_hash")).alias("key")).collect())
    guards = [(*firsts[(k + 1) % len(firsts)][1:], firsts[k][0]) for k in range(len(firsts))]
    table = F.broadcast(docs.sparkSession.createDataFrame(guards, "k_id long, k_hash long, cell int"))  # one row a cell
    guard = keyed.drop("cell").join(table, ["k_id", "k_hash"]).groupBy("cell").agg(F.first("doc_id").alias("doc_id"), F.first("text").alias("text"), F.first("k_id").alias("k_id"), F.first("k_hash").alias("k_hash"))
    columns = ["doc_id", "text", "cell", "k_id", "k_hash", "guard"]
    return keyed.withColumn("guard", F.lit(False)).select(columns).unionByName(guard.withColumn("guard", F.lit(True)).select(columns))


def compare_edited(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited form, and their likeness to each other and the next text.

    Edited: the last quarter of the code points is replaced by as many (or all) first ones of the next
    document.
    """
    cells = in_cells(docs).repartition("cell").sortWithinPartitions("cell", "guard", "k_id", "k_hash")
    return cells.select("doc_id", "text", "cell", "guard").mapInArrow(_compared, SCHEMA)


def _printed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for part in slices(whole, most=8 << 20):
            prints = fingerprints(texts_of(part).to_pylist())
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(prints, pa.string())], names=["doc_id", "fingerprint"])


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint of every row."""
    return docs.select("doc_id", "text").mapInArrow(_printed, "doc_id long, fingerprint string")


_PICKS: dict[tuple[int, int, int], tuple[np.ndarray, list[np.ndarray]]] = {}


def band_steps(scale: int, bands: int, width: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """The sampled steps in the first half of a scale, and which of them each band takes.

    These steps are walked by texts of this scale and of the next finer one alike.
    """
    if (scale, bands, width) not in _PICKS:
        steps = sampled_steps(scale)
        steps = steps[steps < 1 << (scale - 1)]
        pick = np.random.default_rng(scale)
        size = min(width, max(1, len(steps) // 8))  # short texts have few steps
        _PICKS[scale, bands, width] = steps, [np.sort(pick.choice(len(steps), size, replace=False)) for _ in range(bands)] if len(steps) else []
    return _PICKS[scale, bands, width]


def bands_for(least: float, width: int = 4, missed: float = 1e-3) -> int:
    """How many bands a pair of likeness ``least`` needs to be missed by all with chance ``missed``."""
    return math.ceil(math.log(missed) / math.log1p(-(least**width))) if 0 < least < 1 else 1


def band_keys(mark: str, bands: int = 50, width: int = 4) -> list[str]:
    """Keys of bands of sampled steps, at the text's own scale and at the next coarser one."""
    s, x = int(mark.split(":")[0]), bytes.fromhex(mark.split(":")[1])
    if not s:
        return []
    keys = []
    for scale in (s, s + 1):
        inside, picks = band_steps(scale, bands, width)
        values = np.frombuffer(x, np.uint8)[np.searchsorted(sampled_steps(s), inside)]
        for b, at in enumerate(picks):
            if (values[at] != 0).all():
                keys.append(f"{scale}.{b}.{values[at].tobytes().hex()}")
    return keys


def _banded(bands: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys = [band_keys(m, bands) for m in b.column("fingerprint").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(keys, pa.list_(pa.string()))], names=["doc_id", "keys"])

    return run


def _verified(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            like = np.array([likeness(x, y) for x, y in zip(b.column("u_print").to_pylist(), b.column("v_print").to_pylist(), strict=True)])
            yield pa.RecordBatch.from_arrays([b.column("u"), b.column("v"), pa.array(like), pa.array(like >= least)], names=["u", "v", "likeness", "linked"])

    return run


def _block_links(rows: list[tuple], least: float) -> list[tuple[int, int, float]]:
    """Links between the asking and the other documents (doc_id, asks, comp, fingerprint) of one block, as a forest."""
    part = {r[2]: r[2] for r in rows}

    def root(c):
        while part[c] != c:
            part[c] = part[part[c]]
            c = part[c]
        return c

    out = []
    for d, _, c, mark in (r for r in rows if r[1]):
        for e, _, f, other in (r for r in rows if not r[1]):
            if root(c) != root(f) and (like := likeness(mark, other)) >= least:
                part[root(f)] = root(c)
                out.append((min(d, e), max(d, e), like))
    return out


def _block_runner(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush(rows):
            links = _block_links(rows, least)
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in links], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.float64()))], names=["u", "v", "likeness"])

        key, rows = None, []
        for b in batches:
            for *at, d, ask, comp, mark in zip(*(b.column(c).to_pylist() for c in ("grp", "i", "j", "doc_id", "asks", "comp", "fingerprint")), strict=True):
                if at != key and rows:
                    yield flush(rows)
                    rows = []
                key = at
                rows.append((d, ask, comp, mark))
        if rows:
            yield flush(rows)

    return run


def _rest(tested: DataFrame, prints: DataFrame, least: float) -> DataFrame:
    """Links of documents outside their group's main component, by comparison with the whole group in blocks."""
    groups = components(tested).select(F.col("node").alias("doc_id"), F.col("component").alias("grp"))
    parts = components(tested.where("linked")).select(F.col("node").alias("doc_id"), F.col("component").alias("comp"))
    placed = settle(groups.join(parts, "doc_id", "left").withColumn("comp", F.coalesce("comp", "doc_id")))
    by_part = placed.groupBy("grp", "comp").agg(F.count("*").alias("k"))
    main = by_part.groupBy("grp").agg(F.max(F.struct("k", "comp"))["comp"].alias("main"), F.sum("k").alias("n"), F.max("k").alias("most")).where("n > 2 and n > most")
    cut = lambda n: F.ceil(n / BLOCK).cast("int")
    full = placed.join(main, "grp").withColumn("asks", F.col("comp") != F.col("main")).withColumn("rows_i", cut(F.col("n") - F.col("most"))).withColumn("rows_j", cut(F.col("n"))).join(prints, "doc_id")
    place = lambda salt, n: F.pmod(F.xxhash64("doc_id", F.lit(salt)), n).cast("int")
    asking = full.where("asks").withColumn("i", place(1, F.col("rows_i"))).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("rows_j") - 1)))
    others = full.withColumn("asks", F.lit(False)).withColumn("j", place(2, F.col("rows_j"))).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("rows_i") - 1)))
    cells = asking.unionByName(others.select(asking.columns)).select("grp", "i", "j", "doc_id", "asks", "comp", "fingerprint")
    cells = cells.repartition("grp", "i", "j").sortWithinPartitions("grp", "i", "j", "asks", "doc_id")
    return cells.mapInArrow(_block_runner(least), "u long, v long, likeness double").distinct()


def similar_pairs(docs: DataFrame, least: float = 0.6) -> DataFrame:
    """u, v, likeness: verified links that join all documents which share a band and are alike, directly or in steps.

    Each bucket's first document is compared with its other documents; documents that this leaves
    outside their group's main component are compared with the whole group.  The bands miss a pair of
    likeness ``least`` with a chance of about 0.001, more alike ones less.  Equal fingerprints are one
    class with its smallest id, so copies give no pairs of their own.
    """
    prints = settle(fingerprint(docs).where("doc_id is not null").groupBy("fingerprint").agg(F.min("doc_id").alias("doc_id")))
    banded = settle(prints.mapInArrow(_banded(bands_for(least)), "doc_id long, keys array<string>").select("doc_id", F.explode("keys").alias("key")))
    first = banded.groupBy("key").agg(F.min("doc_id").alias("u"), F.count("*").alias("k")).where("k > 1").select("key", "u")
    pairs = banded.join(first, "key").where("doc_id <> u").select("u", F.col("doc_id").alias("v")).distinct()
    ends = lambda c: prints.select(F.col("doc_id").alias(c), F.col("fingerprint").alias(f"{c}_print"))
    asked = pairs.join(ends("v"), "v").join(ends("u"), "u").select("u", "v", "u_print", "v_print")
    tested = settle(asked.mapInArrow(_verified(least), "u long, v long, likeness double, linked boolean"))
    return tested.where("linked").drop("linked").unionByName(_rest(tested, prints, least))
