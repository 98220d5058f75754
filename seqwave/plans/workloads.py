"""The experiment workloads, re-expressed on the given tables: pages, pruning and speed-up by parameter.

Queries are cut from the data at closed-form places, so both engines and all runs see the same ones.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqwave.operators import cost, in_place, knn, sweeps
from seqwave.operators.index import BoxIndex, build_index
from seqwave.operators.range_search import WIDE_FROM, candidate_cells, regions
from seqwave.plans.methods import cut_queries, index_of, range_sql
from seqwave.plans.pieces import Query
from seqwave.plans.registry import query
from seqwave.plans.settling import settle
from seqwave.sources import adapters as src


def cut_many(spark: SparkSession, d: str, name: str, n: int, least: int, most: int, seq_id: str, k: int | None = None, chunks: DataFrame | None = None) -> list[Query]:
    """``n`` queries of ``least`` to ``most`` letters, cut at fixed places of one sequence (of ``chunks``, if they are there)."""
    chunks = settle(src.load_sequences(spark, d, name, 16384, 0).where(F.col("seq_id") == seq_id)) if chunks is None else chunks.where(F.col("seq_id") == seq_id)
    size = chunks.agg(F.max("seq_len")).first()[0]
    most = min(most, size // 2)
    least = min(least, most)
    places = [(f"q{i:03d}", seq_id, (i * 7919) % (size - most + 1), least + (i * 104729) % (most - least + 1)) for i in range(n)]
    return [Query(name, q, None, k) for name, q in sorted(src.substrings(chunks, places).items())]


def kept_index(spark: SparkSession, *args) -> BoxIndex:
    """An index whose boxes and chunks are settled: many searches read them again.

    Corners over a wide alphabet take several times the letters: such boxes are made where the chunks are read, and
    nothing is settled.
    """
    ix = index_of(spark, *args)
    n = spark.sparkContext.defaultParallelism  # a small table is one file and would be one task
    if ix.coefs == 1 and len(ix.alphabet) > WIDE_FROM:
        chunks = ix.chunks.repartition(4 * n, "seq_id", "chunk_no")
        return replace(ix, boxes=build_index(chunks, ix.alphabet, ix.min_exp, ix.levels, ix.capacity, ix.coefs, ix.chunk_len).boxes, chunks=chunks, in_place=True)
    chunks = settle(ix.chunks.repartition(n, "seq_id", "chunk_no"))
    return replace(ix, boxes=settle(build_index(chunks, ix.alphabet, ix.min_exp, ix.levels, ix.capacity, ix.coefs, ix.chunk_len).boxes), chunks=chunks)


def page_costs(index: BoxIndex, searches: list[list[Query]]) -> list[DataFrame]:
    """``page_cost`` of several searches with a radius; an index made in place is passed over once for all of them."""
    if not index.in_place:
        return [page_cost(index, queries) for queries in searches]
    spark = index.chunks.sparkSession
    table = spark.createDataFrame([(no, len(queries)) for no, queries in enumerate(searches)], "spec int, n int")
    met = settle(table.join(in_place.costs(index, searches), "spec", "left").na.fill(0, ["read", "cells_kept"]).crossJoin(cost.total_pages(index.chunks)))
    return [_speedup(met.where(F.col("spec") == no), len(queries)) for no, queries in enumerate(searches)]


def page_cost(index: BoxIndex, queries: list[Query], coefs: int | None = None, seeds: DataFrame | None = None) -> DataFrame:
    """queries, pages (mean over all queries), total_pages, pruned, speedup, cells_kept: the page model, without verification."""
    cells = settle(candidate_cells(index, queries, coefs=coefs).select("query_id", "seq_id", "cell", "m", "seq_len"))
    every = cells if seeds is None else cells.unionByName(seeds.select("query_id", "seq_id", "cell", "m", "seq_len"))
    read = cost.pages(regions(every, index.capacity, F.lit(0))).agg(F.count("*").alias("read"))
    kept = cells.agg(F.count("*").alias("cells_kept"))
    return _speedup(cost.total_pages(index.chunks).crossJoin(read).crossJoin(kept), len(queries))


def _speedup(met: DataFrame, n: int) -> DataFrame:
    return met.select(
        F.lit(n).alias("queries"), (F.col("read") / n).alias("pages"), "total_pages", (1 - F.col("read") / n / F.col("total_pages")).alias("pruned"),
        (F.col("total_pages") * n / F.greatest(F.col("read"), F.lit(1))).alias("speedup"), "cells_kept",
    )


def knn_costs(index: BoxIndex, queries: list[Query], ks: list[int], coefs: int | None = None) -> list[DataFrame]:
    """For every k: pages of both phases of k-NN and the mean radius that the seeds gave.

    The seeds are as many cells as hold the largest k, and are read once; one window of each is measured, and
    bounds the distances of its neighbours.
    """
    top = [Query(x.query_id, x.q, None, max(ks)) for x in queries]
    seeds = settle(knn.seed_cells(index, top, "enough", coefs))
    points = settle(knn.seed_points(index, top, verify_all="anchors", coefs=coefs, cells=seeds))
    out = []
    for k in ks:
        r1 = knn.seed_radius(points, [Query(x.query_id, x.q, None, k) for x in queries])
        ranged = [Query(x.query_id, x.q, r1[x.query_id], k) for x in queries]
        out.append(page_cost(index, ranged, coefs, seeds).withColumn("mean_radius", F.lit(sum(r1.values()) / len(r1))))
    return out


def knn_cost(index: BoxIndex, queries: list[Query], coefs: int | None = None) -> DataFrame:
    """The same for the queries' own k."""
    return knn_costs(index, queries, [queries[0].k], coefs)[0]


def sweep_costs(chunks: DataFrame, alphabet, chunk_len: int, queries: list[Query], searches: list[tuple[int, int, int, int, int]]) -> DataFrame:
    """``knn_costs`` of every (min_exp, levels, capacity, coefs, k), with these four numbers beside: two passes over the letters for all.

    ``chunks``: settled, with a halo that holds the text of a seed cell; a multiple of every capacity long.  Seeds are
    taken for the largest k of each index, as there.
    """
    spark = chunks.sparkSession
    indexes = sorted({x[:4] for x in searches})
    most = {i: max(x[4] for x in searches if x[:4] == i) for i in indexes}
    seeking = [sweeps.Spec(no, [Query(x.query_id, x.q, None, most[i]) for x in queries], i[2], i[3], i[0], i[1]) for no, i in enumerate(indexes)]
    seeds = settle(sweeps.closest_cells(chunks, chunk_len, alphabet, seeking))
    specs, radius, runs = [], {}, []
    for s, i in zip(seeking, indexes, strict=True):
        own = seeds.where(F.col("spec") == s.no)
        ix = build_index(chunks, alphabet, *i, chunk_len)
        points = settle(knn.seed_points(ix, s.queries, verify_all="anchors", coefs=i[3], cells=own.drop("spec")))
        for x in (x for x in searches if x[:4] == i):
            r1 = knn.seed_radius(points, [Query(y.query_id, y.q, None, x[4]) for y in queries])
            no = len(specs)
            radius[no] = sum(r1.values()) / len(r1)
            specs.append((x, sweeps.Spec(no, [Query(y.query_id, y.q, r1[y.query_id], x[4]) for y in queries], i[2], i[3], i[0], i[1])))
            runs.append(sweeps.cell_runs(own.withColumn("spec", F.lit(no)), i[2]))
    met = sweeps.pages_met(stacked([sweeps.kept_runs(chunks, chunk_len, alphabet, [s for _, s in specs]), *runs]))
    table = spark.createDataFrame([(no, radius[no], *x) for no, (x, _) in enumerate(specs)], "spec int, mean_radius double, min_exp int, levels int, capacity int, coefs int, k int")
    n = len(queries)
    out = table.join(met, "spec", "left").na.fill(0, ["read", "cells_kept"]).crossJoin(cost.total_pages(chunks))
    return out.select(
        F.lit(n).alias("queries"), (F.col("read") / n).alias("pages"), "total_pages", (1 - F.col("read") / n / F.col("total_pages")).alias("pruned"),
        (F.col("total_pages") * n / F.greatest(F.col("read"), F.lit(1))).alias("speedup"), "cells_kept", "mean_radius", "min_exp", "capacity", "coefs", "k",
    )


def sweep(spark: SparkSession, d: str, name: str, least: int, seq_id: str, searches: list[tuple[int, int, int, int, int]]) -> DataFrame:
    """``sweep_costs`` of the queries cut from one string of a data set."""
    alphabet = src.ADAPTERS[name][1]
    chunks = settle(src.load_sequences(spark, d, name, CHUNK, HALO))
    queries = cut_many(spark, d, name, N, least, MOST, seq_id, max(x[4] for x in searches), chunks)
    return sweep_costs(chunks, alphabet, CHUNK, queries, searches)


def stacked(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


#: As published: 100 queries of 512 to 10,000 letters (half a string at most, see ``cut_many``), capacity 1000.
N, LEAST, MOST = 100, 512, 10_000
CAPACITIES = (100, 500, 1000, 2000, 3000, 4000)
CAPACITY = 1000
NEIGHBORS = (10, 20, 50, 100, 150, 200, 300, 400, 500)
RATES = (0.01, 0.025, 0.05, 0.075, 0.1)
#: A multiple of every capacity, and of twice those up to 2000.
CHUNK, HALO = 12_000, 16_384


def both_coefs(run, index: BoxIndex) -> list[DataFrame]:
    """``run`` with one and with two coefficients of the same index: the first needs the counts alone."""
    return [run(coefs).withColumn("capacity", F.lit(index.capacity)).withColumn("coefs", F.lit(coefs)) for coefs in (1, 2)]


COSTS = ["queries", "pages", "total_pages", "pruned", "speedup", "cells_kept", "mean_radius"]


@query("w1_capacity")
def w1_capacity(spark, d):
    """10-NN by box capacity, one and two coefficients."""
    return sweep(spark, d, "line_flags", LEAST, "0", [(7, 4, c, coefs, 10) for c in CAPACITIES for coefs in (1, 2)]).select(*COSTS, "capacity", "coefs")


@query("w1_equal_memory")
def w1_equal_memory(spark, d):
    """One coefficient at capacity c against two at 2c: the same memory."""
    asked = [(7, 4, c * coefs, coefs, 10) for c in CAPACITIES if 2 * c <= max(CAPACITIES) for coefs in (1, 2)]
    return sweep(spark, d, "line_flags", LEAST, "0", asked).select(*COSTS, "capacity", "coefs")


@query("w2_window")
def w2_window(spark, d):
    """10-NN with a single row of one window length."""
    out = sweep(spark, d, "line_flags", 1024, "0", [(e, 1, CAPACITY, coefs, 10) for e in (7, 8, 9, 10) for coefs in (1, 2)])
    return out.select(*COSTS, "capacity", "coefs", F.expr("shiftleft(1, min_exp)").alias("window"))


def _neighbors(spark, d, name: str, source: str) -> DataFrame:
    return sweep(spark, d, name, LEAST, source, [(7, 4, CAPACITY, coefs, k) for coefs in (1, 2) for k in NEIGHBORS]).select(*COSTS, "capacity", "coefs", "k")


@query("w3_neighbors")
def w3_neighbors(spark, d):
    """Cost by the number of neighbours."""
    return _neighbors(spark, d, "line_flags", "0")


@query("w3_other_data")
def w3_other_data(spark, d):
    return _neighbors(spark, d, "order_priority", "O")


def edited(q: str, rate: float, letters: str) -> str:
    """``q`` with one edit in every ``1 / rate`` letters: a letter replaced, left out or put in, in turn."""
    n = int(rate * len(q))
    out = list(q)
    for i in range(n):
        at = (i + 1) * len(q) // (n + 1)
        other = letters[(letters.find(q[at]) + 1) % len(letters)]
        out[at] = (other, "", q[at] + other)[i % 3]
    return "".join(out)


def _rates(spark, d, data: str, source: str, edits: bool = False) -> DataFrame:
    """Range queries of one string against all, by error rate; ``edits``: queries carry as many edits as they allow."""
    ix = kept_index(spark, d, "line_flags", 7, 4, CAPACITY, 2, CHUNK, HALO)
    ix = ix.with_boxes(ix.column(data))
    ix = replace(ix, chunks=ix.chunks.where(F.col("seq_id") == data))
    base = cut_many(spark, d, "line_flags", N, LEAST, MOST, source)
    out = []
    for rate in RATES:
        allowed = [Query.at_rate(x.query_id, x.q, rate) for x in base]
        q = [Query(x.query_id, edited(x.q, rate, ix.alphabet.letters), x.radius) for x in allowed] if edits else allowed
        out += [x.withColumn("error_rate", F.lit(rate)) for x in both_coefs(lambda coefs: page_cost(ix, q, coefs), ix)]  # noqa: B023
    return stacked(out)


@query("w4_error_rate_cross")
def w4_cross(spark, d):
    """Queries from another string than the data."""
    return _rates(spark, d, "0", "1")


@query("w4_error_rate_self")
def w4_self(spark, d):
    """Queries from the data itself, with their edits in them."""
    return _rates(spark, d, "0", "0", edits=True)


@query("w7_phrases")
def w7_phrases(spark, d):
    """Benchmark passages against all documents, exactly and with typing errors: pages read of all pages.

    Only passages of 64 letters and more: shorter ones have no pieces, so the page model does not apply.
    """
    ix = kept_index(spark, d, "doc_fold28", 6, 1, 64, 1, 16384, 1024)
    texts = [Query(str(r["item_id"]), r["q"]) for r in src.read_table(spark, d, "benchmark").select("item_id", src.fold28(F.col("text")).alias("q")).where("length(q) >= 64").collect()]  # a fixed, small table
    rates = (0.0, 0.01, 0.05)
    costs = page_costs(ix, [[Query.at_rate(x.query_id, x.q, e) for x in texts] for e in rates])
    return stacked([x.withColumn("error_rate", F.lit(e)) for x, e in zip(costs, rates, strict=True)])


@query("w7_phrase_hits")
def w7_phrase_hits(spark, d):
    """Documents with a benchmark passage, at most one letter in a hundred wrong; passages shorter than a window are scanned for."""
    from seqwave.operators.range_search import range_search

    ix = kept_index(spark, d, "doc_fold28", 6, 1, 64, 1, 16384, 1024)
    texts = [Query.at_rate(str(r["item_id"]), r["q"], 0.01) for r in src.read_table(spark, d, "benchmark").select("item_id", src.fold28(F.col("text")).alias("q")).where("length(q) > 0").collect()]
    return range_search(ix, texts).groupBy("query_id", "seq_id").agg(F.min("distance").alias("distance"))


#: Misspelt part names.
_WORDS = ("smal widget", "red wigdet", "hott ring", "old rod", "blu rnig", "large rods")


@query("w8_dictionary", " UNION ALL ".join(f"SELECT '{w}' AS word, CAST(p_partkey AS VARCHAR) AS seq_id, CAST(levenshtein(lower(p_name), '{w}') AS INT) AS distance FROM part WHERE levenshtein(regexp_replace(lower(p_name), '[^# a-z]', '#', 'gs'), regexp_replace('{w}', '[^# a-z]', '#', 'g')) <= 2 AND levenshtein(lower(p_name), '{w}') <= 2" for w in _WORDS))
def w8_dictionary(spark, d):
    """Misspelt words against the dictionary of part names: folded filter, then the true distance."""
    names = src.read_table(spark, d, "part").select(F.col("p_partkey").cast("string").alias("seq_id"), F.lower("p_name").alias("name"))
    out = []
    for w in _WORDS:
        near = knn.whole_match(src.part_words(spark, d), src.TEXT28.fold_str(w), 2, src.TEXT28).select("seq_id")
        out.append(near.join(names, "seq_id").withColumn("distance", F.levenshtein("name", F.lit(w), 2)).where("distance >= 0").select(F.lit(w).alias("word"), "seq_id", "distance"))
    return stacked(out)


_PAGE_CUTS = ((0, 40), (300, 64), (700, 48))


@query("w10_pages", f"""WITH s AS (SELECT CAST(page_id AS VARCHAR) AS seq_id, regexp_replace(lower(html), '[^# a-z]', '#', 'gs') AS body FROM pages),
q AS ({' UNION ALL '.join(f"SELECT 'p{i}' AS query_id, substr(body, {at + 1}, {n}) AS q FROM s WHERE seq_id = '3' AND length(body) >= {at + n}" for i, (at, n) in enumerate(_PAGE_CUTS))}),
w AS (SELECT query_id, seq_id, start, length(q) AS m, levenshtein(substr(body, start + 1, length(q)), q) AS d FROM (
  SELECT query_id, q, seq_id, body, unnest(range(0, length(body) - length(q) + 1)) AS start FROM s, q WHERE length(body) >= length(q) AND CAST(seq_id AS BIGINT) < 12))
SELECT query_id, seq_id, CAST(start AS BIGINT) AS start, CAST(m AS INT) AS len, CAST(d AS INT) AS distance FROM w WHERE d <= 3 AND CAST(seq_id AS BIGINT) < 12""")
def w10_pages(spark, d):
    """Stretches of one raw web page, with up to three edits, searched on all pages; shown for the first twelve
    (the SQL tests every window of those)."""
    from seqwave.operators.range_search import range_search

    ix = index_of(spark, d, "page_html", 5, 1, 64, 1, 16384, 256)
    body = src.page_html(spark, d).where("seq_id = '3'").select("body").first()
    q = [Query(f"p{i}", body["body"][at : at + n], 3) for i, (at, n) in enumerate(_PAGE_CUTS) if body and len(body["body"]) >= at + n]
    return range_search(ix, q).where(F.col("seq_id").cast("long") < 12)


@query("w9_event_patterns", range_sql("event_user"))
def w9_event_patterns(spark, d):
    from seqwave.operators.range_search import range_search

    return range_search(index_of(spark, d, "event_user", 5, 1, 16, 1), cut_queries(spark, d, "event_user"))


@query("w12_growth")
def w12_growth(spark, d):
    """Letters and index bytes of every data set at this scale."""
    out = []
    for name in ("event_log", "order_priority", "line_flags", "segment"):
        ix = index_of(spark, d, name, 6, 2, 256, 1)
        out.append(ix.size_bytes().select(F.lit(name).alias("data"), "level", "boxes", "index_bytes", "data_bytes"))
    return stacked(out)
