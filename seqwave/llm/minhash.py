"""Near-duplicates by MinHash: many universal hash minima, bands, verification, components.

A document's set is its distinct shingles of ``width`` words (A-Z lower-cased); a text of fewer words
is one shingle; a text without words has an empty set and links with nothing.  Documents link if
their sets' Jaccard similarity reaches ``percent`` per cent.

1. Every document is signed once: set size, a 128-bit digest of the set, ``BANDS * ROWS`` minima.
2. Equal sets become one class (its smallest ``doc_id``); only class heads go on.
3. Heads that share a band are candidates.  A pivot for each bucket (the head with the fewest
   shingles of its own) stands for all pairs: pivot and member are verified, first by signature, then
   on full sets.  So a bucket gives as many rows as it has members.
4. A head is dropped from buckets if so many of its shingles occur in no other candidate that no link
   is possible (an exact bound).
5. Members that are not in the component of most of their group are compared with every other member,
   in blocks of bounded size in which only links come out.  So no link is lost that bands propose.
6. Components by alternating large-star and small-star.

With 20 bands of 4 rows a pair at 0.85 is missed with probability 4e-7, at 0.8 with 3e-5.
Defined cases: null text is empty; rows with a null ``doc_id`` get a null component and are kept;
repeated rows are one document; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqwave.llm.common import mixed, settle, slices, split_words, texts_of, word_codes
from seqwave.llm.components import components

BANDS, ROWS = 20, 4
#: A pair whose signatures agree in a smaller share is no candidate (7 standard errors under 0.85).
SIGNATURE_LEAST = 0.55
#: Heads in one side of a block of the exhaustive comparison.
BLOCK = 256
BROADCAST_MOST = 2_000_000
_rng = np.random.default_rng(20240229)
_A = _rng.integers(1, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_B = _rng.integers(1, 1 << 63, BANDS * ROWS, dtype=np.uint64)
_K = _rng.integers(1, 1 << 63, 16, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_hashes(texts: pa.Array, width: int) -> list[np.ndarray]:
    """The sorted distinct 64-bit shingle hashes of each text."""
    flat, offsets = split_words(texts)
    words, code = word_codes(flat)
    each = pd.util.hash_array(np.array([w.encode().lower() for w in words.to_pylist()], dtype=object), categorize=False) if len(words) else np.zeros(0, np.uint64)
    h = each[code]
    n = max(0, len(h) - width + 1)
    acc = np.zeros(n, dtype=np.uint64)
    for k in range(width):
        acc = mixed(acc + h[k : n + k] * _K[k])
    out = []
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(np.unique(acc[a : b - width + 1]))
        elif b > a:
            x = np.array([b - a], dtype=np.uint64)
            for k in range(a, b):
                x = mixed(x + h[k : k + 1] * _K[k - a])
            out.append(x)
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def minima(s: np.ndarray) -> np.ndarray:
    least = np.full(BANDS * ROWS, ~np.uint64(0))
    for k in range(0, len(s), 2048):
        least = np.minimum(least, (_A[:, None] * s[None, k : k + 2048] + _B[:, None]).min(axis=1))
    return least


def _lists(rows: list[np.ndarray], kind: pa.DataType) -> pa.Array:
    ends = np.concatenate([[0], np.cumsum([len(x) for x in rows])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*rows, np.zeros(0, rows[0].dtype if rows else np.int64)]), kind))


def _signer(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for part in slices(whole):
                sets = shingle_hashes(texts_of(part), width)
                size = np.array([len(s) for s in sets], dtype=np.int64)
                low = [np.zeros(BANDS * ROWS, np.uint64) if not len(s) else minima(s) for s in sets]
                low = np.array(low, dtype=np.uint64).reshape(len(sets), BANDS, ROWS)
                d1 = np.array([s.sum(dtype=np.uint64) for s in sets], dtype=np.uint64)
                d2 = np.array([np.bitwise_xor.reduce(mixed(s)) if len(s) else 0 for s in sets], dtype=np.uint64)
                key = np.zeros((len(sets), BANDS), np.uint64) + _K[8] * np.arange(1, BANDS + 1, dtype=np.uint64)
                for r in range(ROWS):
                    key = mixed(key + low[:, :, r])
                sig = (low >> np.uint64(48)).astype(np.uint16).view(np.int16).reshape(len(sets), -1)
                bands = pa.ListArray.from_arrays(pa.array(np.arange(len(sets) + 1, dtype=np.int32) * BANDS), pa.array(key.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), pa.array(size), pa.array(d1.view(np.int64)), pa.array(d2.view(np.int64)), bands, _lists(list(sig), pa.int16())],
                    names=["doc_id", "n_shingles", "d1", "d2", "bands", "sig"],
                )

    return run


def _setter(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for part in slices(whole):
                sets = shingle_hashes(texts_of(part), width)
                yield pa.RecordBatch.from_arrays([part.column("head"), _lists([s.view(np.int64) for s in sets], pa.int64())], names=["head", "members"])

    return run


def linked(percent: int) -> Column:
    """Whether two heads link: by size, then by signature, then on full sets."""
    n, m = F.size("u_set"), F.size("v_set")
    alike = F.aggregate(F.zip_with("u_sig", "v_sig", lambda a, b: (a == b).cast("int")), F.lit(0), lambda acc, x: acc + x)
    both = F.size(F.array_intersect("u_set", "v_set"))
    enough = 100 * both >= percent * (n + m - both)
    likely = (100 * F.least(n, m) >= percent * F.greatest(n, m)) & (alike >= SIGNATURE_LEAST * BANDS * ROWS)
    return F.when(likely, enough).otherwise(False)


def _block_links(rows: list[tuple], percent: int) -> list[tuple[int, int]]:
    """Links between the asking and the other heads of one block, as a forest."""
    ask = [r for r in rows if r[1]]
    other = [r for r in rows if not r[1]]
    if not ask or not other:
        return []
    sets = {h: s.view(np.uint64) for h, _, _, s in rows}
    part = {h: h for h in sets}

    def root(h):
        while part[h] != h:
            part[h] = part[part[h]]
            h = part[h]
        return h

    for comp in {r[2] for r in rows}:
        own = [r[0] for r in rows if r[2] == comp]
        for h in own:
            part[root(h)] = root(own[0])
    heads = [r[0] for r in other]
    size = np.array([len(sets[h]) for h in heads])
    where = np.repeat(np.arange(len(heads)), size)
    flat = np.concatenate([sets[h] for h in heads])
    order = np.argsort(flat, kind="stable")
    flat, where = flat[order], where[order]
    out = []
    for h, _, _, _ in ask:
        s = sets[h]
        lo, hi = np.searchsorted(flat, s, "left"), np.searchsorted(flat, s, "right")
        n = hi - lo
        at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())
        both = np.bincount(where[at], minlength=len(heads))
        for k in np.flatnonzero(100 * both >= percent * (size + len(s) - both)):
            g = heads[k]
            if g != h and root(g) != root(h):
                part[root(g)] = root(h)
                out.append((h, g))
    return out


def _block_runner(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def flush(rows):
            links = _block_links(rows, percent)
            return pa.RecordBatch.from_arrays([pa.array([x[0] for x in links], pa.int64()), pa.array([x[1] for x in links], pa.int64())], names=["u", "v"])

        key, rows = None, []
        for b in batches:
            sets = b.column("members")
            ends, flat = sets.offsets.to_numpy(), sets.values.to_numpy(zero_copy_only=False)
            for k, (g, i, j, head, ask, comp) in enumerate(zip(*(b.column(c).to_pylist() for c in ("grp", "i", "j", "head", "asks", "comp")), strict=True)):
                if (g, i, j) != key and rows:
                    yield flush(rows)
                    rows = []
                key = (g, i, j)
                rows.append((head, ask, comp, flat[ends[k] : ends[k + 1]].copy()))
        if rows:
            yield flush(rows)

    return run


def sign(docs: DataFrame, width: int) -> DataFrame:
    return docs.select("doc_id", "text").mapInArrow(_signer(width), "doc_id long, n_shingles long, d1 long, d2 long, bands array<long>, sig array<short>")


def _candidate_sets(docs: DataFrame, heads: DataFrame, n: int, width: int) -> DataFrame:
    """Full sets of the candidate heads; their ids are sent to the scan if they are few enough."""
    wanted = F.broadcast(heads) if n <= BROADCAST_MOST else heads
    texts = docs.select(F.col("doc_id").cast("long").alias("head"), "text").join(wanted, "head", "left_semi")
    return texts.mapInArrow(_setter(width), "head long, members array<long>")


def links(docs: DataFrame, heads: DataFrame, width: int, percent: int) -> DataFrame:
    """Edges (u, v) between heads that connect everything the bands propose and full sets confirm.

    ``heads``: head, n_shingles, bands, sig; one row for each distinct set.
    """
    banded = heads.select("head", "n_shingles", F.explode("bands").alias("band"))
    shared = banded.groupBy("band").agg(F.count("*").alias("k")).where("k > 1").select("band")
    members = settle(banded.join(shared, "band"))
    few = settle(members.select("head").distinct())
    sets = settle(_candidate_sets(docs, few, few.count(), width))
    # shingles that no other candidate has bound what a head can share with any other
    single = sets.select("head", F.explode("members").alias("shingle")).groupBy("shingle").agg(F.count("*").alias("k"), F.min("head").alias("head")).where("k = 1")
    own = single.groupBy("head").agg(F.count("*").alias("own"))
    bound = settle(few.join(own, "head", "left").select("head", F.coalesce("own", F.lit(0)).alias("own")))
    members = members.join(bound, "head").where(100 * (F.col("n_shingles") - F.col("own")) >= percent * F.col("n_shingles"))
    members = settle(members.select("band", "head", (F.col("own") / F.col("n_shingles")).alias("odd")))
    pivots = members.groupBy("band").agg(F.min(F.struct("odd", "head")).alias("p"), F.count("*").alias("k")).where("k > 1").select("band", F.col("p.head").alias("u"))
    stars = members.join(pivots, "band").where("head <> u").select("u", F.col("head").alias("v")).distinct()
    facts = heads.select("head", "sig").join(sets, "head")
    ends = lambda c: facts.select(F.col("head").alias(c), F.col("sig").alias(f"{c}_sig"), F.col("members").alias(f"{c}_set"))
    tested = stars.join(ends("v"), "v").join(ends("u"), "u").select("u", "v", "u_sig", "v_sig", "u_set", "v_set")
    tested = settle(tested.select("u", "v", linked(percent).alias("linked")))
    sure = tested.where("linked").select("u", "v")
    return sure.unionByName(_rest(tested, sure, sets, percent))


def _rest(tested: DataFrame, sure: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links of heads outside their group's main component, by comparison with the whole group."""
    groups = components(tested).select(F.col("node").alias("head"), F.col("component").alias("grp"))
    parts = components(sure).select(F.col("node").alias("head"), F.col("component").alias("comp"))
    placed = settle(groups.join(parts, "head", "left").withColumn("comp", F.coalesce("comp", "head")))
    by_part = placed.groupBy("grp", "comp").agg(F.count("*").alias("k"))
    main = by_part.groupBy("grp").agg(F.max(F.struct("k", "comp"))["comp"].alias("main"), F.sum("k").alias("n"), F.max("k").alias("most")).where("n > 2 and n > most")
    heads = placed.join(main, "grp").withColumn("asks", F.col("comp") != F.col("main"))
    cut = lambda n: F.ceil(n / BLOCK).cast("int")
    heads = heads.withColumn("rows_i", cut(F.col("n") - F.col("most"))).withColumn("rows_j", cut(F.col("n")))
    place = lambda salt, n: F.pmod(F.xxhash64("head", F.lit(salt)), n).cast("int")
    full = heads.join(sets, "head").select("grp", "head", "asks", "comp", "members", "rows_i", "rows_j")
    asking = full.where("asks").withColumn("i", place(1, F.col("rows_i"))).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("rows_j") - 1)))
    others = full.withColumn("asks", F.lit(False)).withColumn("j", place(2, F.col("rows_j"))).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("rows_i") - 1)))
    cells = asking.unionByName(others).select("grp", "i", "j", "head", "asks", "comp", "members")
    cells = cells.repartition("grp", "i", "j").sortWithinPartitions("grp", "i", "j", "asks", "head")
    return cells.mapInArrow(_block_runner(percent), "u long, v long")


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of ``docs``."""
    signed = settle(sign(docs, width))
    full = signed.where("n_shingles > 0 and doc_id is not null")
    heads = settle(full.groupBy("d1", "d2").agg(F.min("doc_id").alias("head"), F.first("n_shingles").alias("n_shingles"), F.first("bands").alias("bands"), F.first("sig").alias("sig")))
    edges = links(docs, heads.select("head", "n_shingles", "bands", "sig"), width, percent)
    found = settle(components(edges))
    # a head stands for its class; other documents of a repeated id fall back on themselves
    classes = settle(heads.select("d1", "d2", "head").join(found.withColumnRenamed("node", "head"), "head", "left").select("d1", "d2", F.coalesce("component", "head").alias("component")))
    out = signed.select("doc_id", "n_shingles", "d1", "d2").join(classes, ["d1", "d2"], "left")
    own = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component")).otherwise(F.col("doc_id"))
    out = out.select("doc_id", "n_shingles", own.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_copies(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each group of near-duplicates, all columns kept.

    Texts are not shuffled: ids to drop go to the scan if they are few enough, and only ids that occur
    more than once are reduced to distinct (id, text) pairs.
    """
    judged = settle(near_duplicates(docs, width, percent).select("doc_id", "kept"))
    gone = settle(judged.where("not kept").select("doc_id").distinct())
    again = settle(judged.where("kept and doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id"))
    sent = lambda ids: F.broadcast(ids) if ids.count() <= BROADCAST_MOST else ids
    left = docs.join(sent(gone), "doc_id", "left_anti")
    if again.isEmpty():
        return left.select(*docs.columns)
    single = left.join(sent(again), "doc_id", "left_anti")
    return single.unionByName(left.join(sent(again), "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])).select(*docs.columns)


def sql(width: int = 5, percent: int = 80) -> str:
    """DuckDB: the same rows by comparing all pairs that share a shingle."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return f"""WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{upper}', '{upper.lower()}'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {width} THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - {width} + 2), lambda i: array_to_string(w[i:i + {width - 1}], ' '))) END AS s FROM words),
flat AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
links AS (
  SELECT a.doc_id AS u, b.doc_id AS v FROM flat a JOIN flat b ON a.x = b.x AND a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= {percent} * (a.n + b.n - count(*))),
reach(doc_id, other) AS (
  SELECT doc_id, doc_id FROM sets UNION SELECT r.doc_id, l.v FROM reach r JOIN links l ON l.u = r.other)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, min(r.other) AS component_id, s.doc_id = min(r.other) AS kept
FROM sets s JOIN reach r USING (doc_id) GROUP BY s.doc_id, s.s"""
