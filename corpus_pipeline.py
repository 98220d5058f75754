"""A corpus pipeline of five stages, from raw documents to packed training sequences.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last keep the columns of
``documents``.  Defined cases are those of the operators: null or empty texts are handled as empty,
rows with a null ``doc_id`` pass, extra columns are kept, an empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqwave.llm import minhash, mixing, packing, pii, quality_classifier
from seqwave.llm.common import documents, labels, settle, small_batches
from seqwave.llm.queries import _tokenizer


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier scores at 0.5 or more."""
    small_batches(spark)
    return quality_classifier.keep_good(docs, labels(spark, sf_dir))


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five words, 0.8)."""
    small_batches(spark)
    return minhash.drop_copies(docs, width=5, percent=80)


def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced by the kind in brackets; ``n_chars`` follows."""
    small_batches(spark)
    return pii.redact(docs).withColumn("n_chars", F.length("text").cast("long"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    small_batches(spark)
    return mixing.mix_documents(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 2048 tokens."""
    small_batches(spark)
    return packing.pack(docs, _tokenizer("word_bpe_49k.json"), width=2048, end_id=1, batch_bytes=4 << 20)


STAGES = [
    ("quality_classifier", classify),
    ("minhash_dedup", deduplicate),
    ("pii", redact),
    ("mixing", mix),
    ("packing", pack),
]
#: Fitting, iteration and tokenizers have no SQL form; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = settle(docs)
    return docs
