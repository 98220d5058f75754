"""The multi-resolution box index.

For every window length ``2 ** (min_exp + i)`` a window slides over each string; ``capacity`` consecutive
windows share a box: the smallest and largest value of each count (and half difference).  Boxes are flat
integer columns, so Parquet keeps statistics of each dimension and prunes row groups.

Chunk borders are box borders, so each chunk makes its boxes alone: no shuffle.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet
from seqwave.functions.vectors import freq_vector, letter_count, minus, plus
from seqwave.plans.settling import settle

KEYS = ["level", "w", "seq_id", "box_no", "start_lo", "start_hi", "seq_len"]


def dims(alphabet: Alphabet, coefs: int) -> list[str]:
    return [f"{v}_{side}_{i}" for v in "ab"[:coefs] for side in ("lo", "hi") for i in range(len(alphabet))]


def schema(alphabet: Alphabet, coefs: int) -> str:
    return "level int, w int, seq_id string, box_no long, start_lo long, start_hi long, seq_len long, " + ", ".join(f"{d} int" for d in dims(alphabet, coefs))


def cumulative(text: str, letters: str) -> np.ndarray:
    """Counts of each letter in every prefix: (len + 1, letters)."""
    codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    hit = codes[:, None] == np.array([ord(c) for c in letters], np.uint32)[None, :]
    return np.vstack([np.zeros((1, len(letters)), np.int32), np.cumsum(hit, axis=0, dtype=np.int32)])


def _builder(letters: str, exps: list[int], capacity: int, coefs: int):
    names = KEYS + [f"{v}_{side}_{i}" for v in "ab"[:coefs] for side in ("lo", "hi") for i in range(len(letters))]

    def boxes(seq_id: str, start: int, body: str, halo: str, seq_len: int) -> Iterator[pa.RecordBatch]:
        c = cumulative(body + halo, letters)
        for exp in exps:
            w = 1 << exp
            n = min(len(body), seq_len - w + 1 - start)
            if n <= 0:
                continue
            if n + w > len(c):
                raise ValueError(f"chunks need a halo of {w - 1} letters for windows of {w}")
            a = c[w : w + n] - c[:n]
            values = [a] if coefs == 1 else [a, 2 * (c[w // 2 : w // 2 + n] - c[:n]) - a]
            at = np.arange(0, n, capacity)
            k = len(at)
            cols = [np.full(k, exp, np.int32), np.full(k, w, np.int32), pa.array([seq_id] * k), (start + at) // capacity, start + at, start + np.minimum(at + capacity, n) - 1, np.full(k, seq_len, np.int64)]
            for v in values:
                for reduced in (np.minimum.reduceat(v, at, axis=0), np.maximum.reduceat(v, at, axis=0)):
                    cols += [np.ascontiguousarray(reduced[:, i], np.int32) for i in range(len(letters))]
            yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in cols], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for row in zip(*(b.column(x).to_pylist() for x in ("seq_id", "start", "body", "halo", "seq_len")), strict=True):
                yield from boxes(*row)

    return run


def windows(seqs: DataFrame, w: int, alphabet: Alphabet) -> DataFrame:
    """seq_id, seq_len, start, a, b of every window of whole strings (seq_id, body): the plain-expression form."""
    n = F.length("body")
    at = seqs.where(n >= w).select("seq_id", n.cast("long").alias("seq_len"), "body", F.explode(F.sequence(F.lit(0), n - w)).alias("start"))
    left = freq_vector(F.substring("body", F.col("start") + 1, F.lit(w // 2)), alphabet)
    right = freq_vector(F.substring("body", F.col("start") + 1 + w // 2, F.lit(w - w // 2)), alphabet)
    halves = at.select("seq_id", "seq_len", F.col("start").cast("long").alias("start"), left.alias("l"), right.alias("r"))
    return halves.select("seq_id", "seq_len", "start", plus(F.col("l"), F.col("r")).alias("a"), minus(F.col("l"), F.col("r")).alias("b"))


def slide(chunks: DataFrame, w: int) -> DataFrame:
    """seq_id, seq_len, start, piece: the text of every window, from chunks with a halo of ``w - 1`` letters at least.

    The letters of a window are all that is copied, so a window of a long string costs no more than one of a short string.
    """
    if chunks.schema["halo"].metadata.get("halo", -1) < w - 1:
        raise ValueError(f"chunks need a halo of {w - 1} letters for windows of {w}")
    n = F.least(F.length("body").cast("long"), F.col("seq_len") - F.col("start") - w + 1).cast("int")
    # few bytes with much work in each: their number of partitions must not follow their size
    spread = chunks.repartition(4 * chunks.sparkSession.sparkContext.defaultParallelism, "seq_id", "chunk_no")
    at = spread.select("seq_id", "seq_len", F.col("start").alias("base"), F.concat("body", "halo").alias("text"), n.alias("n")).where("n > 0")
    cut = F.transform(F.sequence(F.lit(0), F.col("n") - 1), lambda i: F.struct(i.alias("i"), F.substring("text", i + 1, F.lit(w)).alias("piece")))
    return at.select("seq_id", "seq_len", "base", F.explode(cut).alias("x")).select("seq_id", "seq_len", (F.col("base") + F.col("x.i")).alias("start"), "x.piece")


def chunk_windows(chunks: DataFrame, w: int, alphabet: Alphabet) -> DataFrame:
    """``windows`` of chunked strings: the same rows without a whole string in any of them.

    Counts are added letter by letter, in compiled code: functions over arrays are interpreted for every window.
    """
    halves = slide(chunks, w).select("seq_id", "seq_len", "start", F.substring("piece", 1, w // 2).alias("left"), F.substring("piece", w // 2 + 1, w - w // 2).alias("right"))
    each = [(letter_count(F.col("left"), c), letter_count(F.col("right"), c)) for c in alphabet.letters]
    return halves.select("seq_id", "seq_len", "start", F.array(*[x + y for x, y in each]).alias("a"), F.array(*[x - y for x, y in each]).alias("b"))


def build_boxes(wins: DataFrame, exp: int, capacity: int, alphabet: Alphabet, coefs: int) -> DataFrame:
    """Boxes of windows by aggregation (partial sums before the shuffle)."""
    aggs = []
    for v in "ab"[:coefs]:
        for side, f in (("lo", F.min), ("hi", F.max)):
            aggs += [f(F.col(v)[i]).alias(f"{v}_{side}_{i}") for i in range(len(alphabet))]
    out = wins.groupBy("seq_id", F.floor(F.col("start") / capacity).alias("box_no")).agg(F.min("start").alias("start_lo"), F.max("start").alias("start_hi"), F.max("seq_len").alias("seq_len"), *aggs)
    return out.withColumn("level", F.lit(exp)).withColumn("w", F.lit(1 << exp)).select(*KEYS, *dims(alphabet, coefs))


@dataclass(frozen=True)
class BoxIndex:
    """Boxes, the chunks they were made from, and the parameters."""

    boxes: DataFrame
    chunks: DataFrame
    alphabet: Alphabet
    min_exp: int
    levels: int
    capacity: int
    coefs: int
    chunk_len: int
    supers: DataFrame | None = None
    group: int = 0
    #: Searches make the boxes where they read the chunks, instead of reading boxes (``operators.in_place``).
    in_place: bool = False

    def row(self, exp: int) -> DataFrame:
        return self.boxes.where(F.col("level") == exp)

    def column(self, seq_id: str) -> DataFrame:
        return self.boxes.where(F.col("seq_id") == seq_id)

    def with_boxes(self, boxes: DataFrame) -> BoxIndex:
        return replace(self, boxes=boxes)

    def size_bytes(self, corner_bytes: int = 4, start_bytes: int = 4) -> DataFrame:
        """level, boxes, index_bytes, data_bytes, share: corners and first starts against letters."""
        data = self.chunks.agg(F.sum(F.length("body")).alias("data_bytes"))
        each = 2 * self.coefs * len(self.alphabet) * corner_bytes + start_bytes
        return (
            self.boxes.groupBy("level").agg(F.count("*").alias("boxes")).crossJoin(F.broadcast(data))
            .select("level", "boxes", (F.col("boxes") * each).alias("index_bytes"), "data_bytes", (F.col("boxes") * each / F.col("data_bytes")).alias("share"))
        )

    def volume(self) -> Column:
        out = F.lit(1.0)
        for i in range(len(self.alphabet)):
            out = out * (F.col(f"a_hi_{i}") - F.col(f"a_lo_{i}") + 1)
        return out

    def avg_volume(self) -> DataFrame:
        """level, boxes, avg_volume, avg_log10 of the count dimensions of boxes."""
        v = self.volume()
        return self.boxes.groupBy("level").agg(F.count("*").alias("boxes"), F.avg(v).alias("avg_volume"), F.avg(F.log10(v)).alias("avg_log10"))

    def super_boxes(self, group: int = 64) -> DataFrame:
        """Boxes of ``group`` consecutive boxes: a coarser grain to scan first."""
        aggs = [(F.min if "_lo_" in d else F.max)(d).alias(d) for d in dims(self.alphabet, self.coefs)]
        return self.boxes.groupBy("level", "w", "seq_id", F.floor(F.col("box_no") / group).alias("super_no")).agg(
            F.min("start_lo").alias("start_lo"), F.max("start_hi").alias("start_hi"), F.max("seq_len").alias("seq_len"), *aggs
        )

    def coarse(self, group: int = 64) -> BoxIndex:
        """The same index with super-boxes kept beside it: searches with a radius scan them first, and read boxes
        of those super-boxes alone that a piece reaches.  They are not kept when strings are added or grow."""
        return replace(self, supers=settle(self.super_boxes(group)), group=group)

    def without_supers(self) -> BoxIndex:
        return replace(self, supers=None)

    def append_sequences(self, chunks: DataFrame) -> BoxIndex:
        """Index with new strings added: only their boxes are made."""
        more = build_index(chunks, self.alphabet, self.min_exp, self.levels, self.capacity, self.coefs, self.chunk_len)
        return replace(self, boxes=self.boxes.unionByName(more.boxes), chunks=self.chunks.unionByName(chunks), supers=None)

    def extend_sequences(self, seqs: DataFrame) -> BoxIndex:
        """Index after strings grew at the end.  ``seqs``: seq_id, body (the new letters).

        Only the last chunk of each grown string is made anew, with the new letters behind it; earlier
        chunks change in their halo alone, and their boxes only where a window reached the old end.
        """
        last = self.chunks.groupBy("seq_id").agg(F.max("chunk_no").alias("top"))
        halo = self.chunks.agg(F.max(F.length("halo"))).first()[0] or 0
        back = math.ceil(((1 << (self.min_exp + self.levels - 1)) + halo) / self.chunk_len)
        grown = seqs.join(last, "seq_id").select("seq_id", F.col("body").alias("new"), F.greatest(F.lit(0), F.col("top") - back).alias("from_no"))
        tail = self.chunks.join(grown, "seq_id").where("chunk_no >= from_no")
        text = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("chunk_no", "body"))), lambda x: x["body"]), "")
        joined = tail.groupBy("seq_id", "from_no", "new").agg(text.alias("old"), F.max("seq_len").alias("was")).select("seq_id", (F.col("from_no") * self.chunk_len).alias("base"), F.concat("old", "new").alias("body"), (F.col("was") + F.length("new")).alias("seq_len"))
        n = F.length("body")
        at = joined.select("seq_id", "base", "body", "seq_len", F.explode(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0)), F.lit(self.chunk_len))).alias("s"))
        need = max(halo, (1 << (self.min_exp + self.levels - 1)) - 1)
        made = at.select(
            "seq_id", F.floor((F.col("base") + F.col("s")) / self.chunk_len).alias("chunk_no"), (F.col("base") + F.col("s")).cast("long").alias("start"),
            F.substring("body", F.col("s") + 1, F.lit(self.chunk_len)).alias("body"), F.substring("body", F.col("s") + 1 + self.chunk_len, F.lit(need)).alias("halo"), "seq_len",
        )
        length = joined.select("seq_id", F.col("seq_len").alias("now"), F.floor(F.col("base") / self.chunk_len).alias("base_no"))
        kept = self.chunks.join(length, "seq_id", "left").where("now is null or chunk_no < base_no").withColumn("seq_len", F.coalesce("now", "seq_len")).drop("now", "base_no")
        boxes = build_index(made, self.alphabet, self.min_exp, self.levels, self.capacity, self.coefs, self.chunk_len).boxes
        old = self.boxes.join(length, "seq_id", "left").where(F.col("now").isNull() | (F.col("start_lo") < F.col("base_no") * self.chunk_len)).withColumn("seq_len", F.coalesce("now", "seq_len")).select(*self.boxes.columns)
        return replace(self, boxes=old.unionByName(boxes), chunks=kept.unionByName(made), supers=None)

    def write(self, path: str, files: int = 8) -> None:
        """Boxes by level, sorted by place, and chunks by place: scans read in position order."""
        self.boxes.repartitionByRange(files, "level", "seq_id", "box_no").sortWithinPartitions("seq_id", "box_no").write.mode("overwrite").partitionBy("level").parquet(f"{path}/boxes")
        self.chunks.repartitionByRange(files, "seq_id", "chunk_no").sortWithinPartitions("seq_id", "chunk_no").write.mode("overwrite").parquet(f"{path}/chunks")

    def read_back(self, spark: SparkSession, path: str) -> BoxIndex:
        boxes = spark.read.schema(schema(self.alphabet, self.coefs)).parquet(f"{path}/boxes").select(*self.boxes.columns)
        return replace(self, boxes=boxes, chunks=spark.read.schema(self.chunks.schema).parquet(f"{path}/chunks"))


def build_index(chunks: DataFrame, alphabet: Alphabet, min_exp: int = 6, levels: int = 3, capacity: int = 64, coefs: int = 2, chunk_len: int = 65536) -> BoxIndex:
    """Index of chunked sequences; ``capacity`` must divide the chunk length."""
    if chunk_len % capacity:
        raise ValueError("the box capacity must divide the chunk length")
    exps = list(range(min_exp, min_exp + levels))
    boxes = chunks.select("seq_id", "start", "body", "halo", "seq_len").mapInArrow(_builder(alphabet.letters, exps, capacity, coefs), schema(alphabet, coefs))
    return BoxIndex(boxes, chunks, alphabet, min_exp, levels, capacity, coefs, chunk_len)


def build_index_expr(seqs: DataFrame, alphabet: Alphabet, min_exp: int, levels: int, capacity: int, coefs: int) -> DataFrame:
    """The same boxes by plain expressions, over whole strings (seq_id, body) or over chunks."""
    out = None
    made = chunk_windows if "halo" in seqs.columns else windows
    for exp in range(min_exp, min_exp + levels):
        part = build_boxes(made(seqs, 1 << exp, alphabet), exp, capacity, alphabet, coefs)
        out = part if out is None else out.unionByName(part)
    return out


def largest_capacity(limit_bytes: float, data_bytes: int, alphabet: Alphabet, coefs: int, levels: int) -> int:
    """Smallest box capacity whose index stays under a memory limit (memory-equal comparisons)."""
    each = 2 * coefs * len(alphabet) * 4 + 4
    return max(1, math.ceil(levels * data_bytes * each / limit_bytes))
