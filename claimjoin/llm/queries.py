"""Registered queries of this subpackage, each over its whole table, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, fixity, jaccard, langid, line_dedup, packing, secrets, sharding, suffix_dedup, winnow
from .common import documents


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(documents(spark, sf_dir))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.leaks(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify_documents(documents(spark, sf_dir))


def op3_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = langid.identify_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"), documents(spark, sf_dir))
    return pages.withColumnRenamed("doc_id", "page_id")


def op4_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.near_classes(documents(spark, sf_dir)).select("doc_id", "class_id", "n_links")


def vocabulary() -> str:
    """Place of the public vocabulary file on the machine that calls this."""
    from claimjoin import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(packing.token_pieces(documents(spark, sf_dir), vocabulary))


def op6_fixity_audit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixity.planted_audit(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(documents(spark, sf_dir))


def op8_histogram_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_table(documents(spark, sf_dir))


def op9_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnow.compare_with_edits(documents(spark, sf_dir))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = line_dedup.remove_boilerplate(documents(spark, sf_dir))
    return rows.select("doc_id", "n_lines", "n_removed", F.md5(F.col("text").cast("binary")).alias("kept_md5"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_suffix_dedup": op1_suffix_dedup,
    "op2_decontamination": op2_decontamination,
    "op3_language_id": op3_language_id,
    "op3_pages": op3_pages,
    "op4_ngram_jaccard": op4_ngram_jaccard,
    "op5_packing": op5_packing,
    "op6_fixity_audit": op6_fixity_audit,
    "op7_secret_scan": op7_secret_scan,
    "op8_histogram_shards": op8_histogram_shards,
    "op9_winnowing": op9_winnowing,
    "op10_line_dedup": op10_line_dedup,
}

ORACLES: dict[str, str] = {"op6_fixity_audit": fixity.oracle(), "op10_line_dedup": line_dedup.oracle()}
