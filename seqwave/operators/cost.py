"""Cost and accuracy measures: pages, comparisons, pruned share, speed-up, false hits, tightness."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqwave.operators.index import BoxIndex
from seqwave.operators.range_search import PAGE, candidate_cells, regions, verify
from seqwave.plans.pieces import Query, query_table


def total_pages(chunks: DataFrame) -> DataFrame:
    """total_pages: what a scan reads."""
    return chunks.where("chunk_no = 0").agg(F.sum(F.ceil(F.col("seq_len") / PAGE)).cast("long").alias("total_pages"))


def pages(areas: DataFrame) -> DataFrame:
    """query_id, seq_id, page_no: distinct pages that regions meet."""
    span = F.sequence(F.floor(F.col("lo") / PAGE), F.floor((F.col("hi") - 1) / PAGE))
    return areas.where("hi > lo").select("query_id", "seq_id", F.explode(span).alias("page_no")).distinct()


def page_runs(read: DataFrame) -> DataFrame:
    """query_id, pages, runs: how many runs of adjacent pages a reader in position order makes."""
    w = Window.partitionBy("query_id", "seq_id").orderBy("page_no")
    new = F.when(F.col("page_no") - F.lag("page_no").over(w) == 1, 0).otherwise(1)
    return read.withColumn("new", new).groupBy("query_id").agg(F.count("*").alias("pages"), F.sum("new").alias("runs"))


def search_cost(index: BoxIndex, queries: list[Query], coefs: int | None = None, seeds: DataFrame | None = None) -> DataFrame:
    """One row per query: pages, total_pages, cells, comparisons, dp_cells, scan_dp_cells, answers, false_hits, pruned, speedup.

    ``dp_cells``: table cells that a free-start pass over the text of the kept cells fills (texts of neighbouring
    cells overlap by the query's length, so small cells may cost more than a scan); ``scan_dp_cells``: the same over all strings.  ``seeds``: cells read in a first phase; their pages count once with those of the second.
    """
    cells = candidate_cells(index, queries, coefs=coefs)
    spark = index.boxes.sparkSession
    r = F.broadcast(query_table(spark, queries).select("query_id", "radius"))
    every = cells if seeds is None else cells.unionByName(seeds.select(*cells.columns))
    read = pages(regions(every.join(r, "query_id"), index.capacity, F.lit(0))).groupBy("query_id").agg(F.count("*").alias("pages"))
    held = F.least(F.lit(index.capacity), F.col("seq_len") - F.col("m") + 1 - F.col("cell") * index.capacity)
    lo = F.col("cell") * index.capacity
    swept = F.col("m") * (F.least(F.col("seq_len"), lo + index.capacity - 1 + F.col("m")) - lo)
    tested = cells.groupBy("query_id").agg(F.count("*").alias("cells"), F.sum(held).alias("comparisons"), F.sum(swept).alias("dp_cells"))
    letters = index.chunks.where("chunk_no = 0").agg(F.sum("seq_len").alias("letters"))
    hits = verify(cells, index, queries).groupBy("query_id").agg(F.count("*").alias("answers"))
    base = query_table(spark, queries).select("query_id", "radius", "m").crossJoin(F.broadcast(total_pages(index.chunks))).crossJoin(F.broadcast(letters))
    out = base.join(read, "query_id", "left").join(tested, "query_id", "left").join(hits, "query_id", "left").na.fill(0, ["pages", "cells", "comparisons", "dp_cells", "answers"])
    return out.select(
        "query_id", "m", "radius", "pages", "total_pages", "cells", "comparisons", "dp_cells", (F.col("m") * F.col("letters")).alias("scan_dp_cells"), "answers", (F.col("comparisons") - F.col("answers")).alias("false_hits"),
        (1 - F.col("pages") / F.col("total_pages")).alias("pruned"), (F.col("total_pages") / F.greatest(F.col("pages"), F.lit(1))).alias("speedup"),
    )


def parquet_bytes(spark: SparkSession, path: str) -> DataFrame:
    """level (null: chunks), files, bytes of an index that ``BoxIndex.write`` put to ``path``: file sizes, no content is read."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", True).option("pathGlobFilter", "*.parquet").load(path).select("path", "length")
    level = F.regexp_extract("path", "/level=([0-9]+)/", 1)
    return files.groupBy(F.when(level != "", level.cast("int")).alias("level")).agg(F.count("*").alias("files"), F.sum("length").alias("bytes"))


def phase_radii(radii: dict[str, int], answers: DataFrame) -> DataFrame:
    """query_id, r1, rk, ratio: the radius that the seeds gave, the distance of the last neighbour, and how far the
    first overshoots the second (null if the last neighbour is exact)."""
    first = answers.sparkSession.createDataFrame(list(radii.items()), "query_id string, r1 int")
    last = answers.groupBy("query_id").agg(F.max("distance").alias("rk"))
    return last.join(F.broadcast(first), "query_id").select("query_id", "r1", "rk", F.when(F.col("rk") > 0, F.col("r1") / F.col("rk")).alias("ratio"))


def lost_answers(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """Answers of the scan that a search lost; must be empty."""
    cols = ["query_id", "seq_id", "start", "len", "distance"]
    return truth.select(cols).exceptAll(answers.select(cols))


def recall(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, compared, lost: how many answers of a scan there are, and how many of them a search lost."""
    lost = lost_answers(answers, truth).groupBy("query_id").agg(F.count("*").alias("lost"))
    return truth.groupBy("query_id").agg(F.count("*").alias("compared")).join(lost, "query_id", "left").na.fill(0, ["lost"])


def substring_space(n: int, m: int, r: int) -> int:
    """Substrings that a brute-force range search has to look at."""
    return sum(max(0, n - length + 1) for length in range(max(1, m - r), m + r + 1))


def vector_space_size(w: int, sigma: int) -> int:
    """Possible count vectors of ``w`` letters over an alphabet of ``sigma``."""
    import math

    return math.comb(w + sigma - 1, w)


def vector_space(w: str, sigma: int) -> Column:
    """The same for a column of lengths: every step of the product is a whole number itself."""
    out = "1L"
    for i in range(1, sigma):
        out = f"({out} * ({w} + {i})) div {i}"
    return F.expr(out)
