"""Files: nucleotide text, query files, and the writers of chunks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def nucleotide_text(spark: SparkSession, path: str) -> DataFrame:
    """seq_id, body of header-and-lines text (a header starts with ``>``), one sequence per header.

    Records are split by the reader at the header sign, so files are read in parallel and no line
    numbers are needed.  Lower-case letters are raised; the name is the header's first word.
    """
    raw = spark.read.option("lineSep", "\n>").text(path)
    record = F.regexp_replace("value", r"^>", "")
    head = F.regexp_extract(record, r"^([^\n]*)", 1)
    body = F.upper(F.regexp_replace(F.regexp_replace(record, r"^[^\n]*\n?", ""), r"\s", ""))
    return raw.where(F.trim("value") != "").select(F.regexp_extract(head, r"^\s*(\S*)", 1).alias("seq_id"), body.alias("body"))


def read_queries(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """query_id, q, radius, k from CSV or JSON files, or one query a line (``text``, ids by line content)."""
    schema = "query_id string, q string, radius int, k int"
    if kind == "csv":
        return spark.read.schema(schema).option("header", True).csv(path)
    if kind == "json":
        return spark.read.schema(schema).json(path)
    lines = spark.read.text(path).where("value <> ''")
    return lines.select(F.md5("value").alias("query_id"), F.col("value").alias("q"), F.lit(None).cast("int").alias("radius"), F.lit(None).cast("int").alias("k"))


def write_bucketed(df: DataFrame, table: str, buckets: int = 16) -> None:
    """Boxes or chunks as a table bucketed by sequence, so that the join that fetches text needs no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, "seq_id").sortBy("seq_id").saveAsTable(table)
