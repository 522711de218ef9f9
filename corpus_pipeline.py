"""Training-corpus pipeline: five stages, each over all that its predecessor kept.

Language ID, cross-site line dedup, near-duplicate removal, benchmark
decontamination, packing into token sequences. Every stage but the last returns the
columns of ``documents``; its output is written as Parquet and read by the next.
Null texts pass language ID as rejected; an empty table gives an empty result. Rows are
known by id and text, so other texts of a repeated id stay apart; of repeated rows
near-duplicate removal keeps one. ``run`` leaves its intermediate tables in the shared
folder while its result may still be read; ``llm.common.drop_written`` deletes them.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from claimjoin.llm import decontam, jaccard, langid, line_dedup, packing
from claimjoin.llm.common import row_key, shared_dir
from claimjoin.llm.queries import vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is accepted; ``lang`` becomes the language found."""
    found = langid.identify_documents(docs.withColumn("doc_id", row_key()))
    found = found.where("accepted").groupBy(F.col("doc_id").alias("_key")).agg(F.min("lang_pred").alias("_lang"))
    kept = docs.withColumn("_key", row_key()).join(found, "_key").withColumn("lang", F.col("_lang"))
    return kept.select(*[c for c in docs.columns])


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, each without its boilerplate lines; ``n_chars`` follows the text."""
    kept = line_dedup.remove_boilerplate(docs, copies_whole=True)
    return kept.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates."""
    return jaccard.one_of_each(docs).select(*docs.columns)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontam.decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with their sequence and offset."""
    return packing.pack(packing.token_pieces(docs, vocabulary))


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", dedup_lines),
    ("ngram_jaccard", drop_near_duplicates),
    ("decontamination", drop_leaks),
    ("packing", pack_sequences),
]

#: Trained models and tokenisers have no SQL; the stages are tested against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's output is a table in the shared folder."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{base}/{name}")
        docs = spark.read.schema(out.schema).parquet(f"{base}/{name}")
    return docs
