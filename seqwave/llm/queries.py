"""The queries of the training-data operators: each applies one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from seqwave.llm import fingerprints, minhash, mixing, packing, pii, quality_classifier, quality_rules, token_counts, toxicity, url_filters
from seqwave.llm.common import documents, labels


def _tokenizer(name: str) -> str:
    from seqwave import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(documents(spark, sf_dir))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score(documents(spark, sf_dir), labels(spark, sf_dir))


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.compare_edited(documents(spark, sf_dir))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(documents(spark, sf_dir))


def op5_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.score(documents(spark, sf_dir), labels(spark, sf_dir), target="quality")


def op6_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return url_filters.judge(url_filters.dated_pages(pages), url_filters.dated_entries(pages))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir), _tokenizer("word_bpe_49k.json"), width=2048, end_id=1)


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(documents(spark, sf_dir), _tokenizer("byte_bpe_50k.json"), limit=1024)


def op9_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(documents(spark, sf_dir), width=3, percent=85)


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(documents(spark, sf_dir))


QUERIES = {
    f.__name__: f
    for f in (
        op1_pii, op2_toxicity, op3_fingerprints, op4_quality_rules, op5_quality_classifier, op6_url_filters,
        op7_packing, op8_token_counts, op9_minhash, op10_mixing,
    )
}
SQL: dict[str, str] = {"op1_pii": pii.sql(), "op6_url_filters": url_filters.sql(), "op9_minhash": minhash.sql(3, 85)}
