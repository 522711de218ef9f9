"""Language identification by Bayesian evidence fusion.

Four kinds of evidence meet in one posterior for each document:

* text: log likelihood of its byte trigrams under a model of each language,
  trained on a bounded sample of labelled rows (``sample_rows``), tempered to the
  weight of at most ``TEXT_WEIGHT`` independent trigrams;
* the declared markup language and the address suffix: how often each declared
  value occurs with each language, counted over the whole corpus;
* the host: a prior from all of the host's documents, smoothed towards that of
  its parent domain, that towards the suffix's and that towards the corpus.

The counts are grouped aggregations over the text verdicts of *all* documents, so a
host with a third of the rows is combined before it is exchanged.

A declared language counts by its primary subtag (``pt`` of ``pt-BR``), of any length. In
``documents`` the declared language is also what the text models are fitted on; so that it
is not heard twice, ``identify_documents`` fits on a bounded sample of rows, counts the
declared evidence by what the *texts* of all rows say, and ``held_out_accuracy`` tells how
often the text alone is right on rows outside the sample's half.

Null or absent evidence counts as none; a text without trigrams leaves the other
evidence to decide. A document is accepted if its best posterior is at least
``accept`` and its text has a letter. Repeated rows have the same result; an empty
table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import as_binary, chunks, freeing, written

SLOTS = 1 << 14
TEXT_WEIGHT = 60.0
#: Strength of each parent's prior, in documents.
PRIOR_STRENGTH = 8.0


def trigram_slots(data: np.ndarray) -> np.ndarray:
    """Slot of the trigram that starts at each byte (ASCII letters in lower case)."""
    upper = (data >= 65) & (data <= 90)
    b = (data + (upper * np.uint8(32))).astype(np.uint32)
    return ((b[:-2] * np.uint32(40503) ^ b[1:-1] * np.uint32(10007) ^ b[2:] * np.uint32(611)) * np.uint32(2654435761)) >> np.uint32(32 - 14)


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        langs = np.array(batch.column(0).to_pylist(), object)
        data, offsets = as_binary(batch.column(1))
        for lang in sorted(set(langs)):
            total = np.zeros(SLOTS, np.int64)
            for r in np.flatnonzero(langs == lang):
                text = data[offsets[r] : offsets[r + 1]]
                if len(text) > 2:
                    total += np.bincount(trigram_slots(text), minlength=SLOTS)
            at = np.flatnonzero(total)
            yield pa.record_batch([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int32()), pa.array(total[at], pa.int64())], names=["lang", "slot", "n"])


def train(labelled: DataFrame, sample_rows: int = 2000) -> tuple[list[str], np.ndarray]:
    """Languages and log probabilities ``[slot, language]``.

    ``labelled`` has ``lang`` and ``text``; at most ``sample_rows`` rows of each
    language are used, chosen by a hash of id and text. The model has ``SLOTS`` rows at
    any size of the corpus.
    """
    labelled = labelled.where("lang is not null and length(text) > 2").select("lang", "text", *[c for c in ("doc_id",) if c in labelled.columns])
    counts = {r.lang: r.n for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row a language
    langs = sorted(counts)
    if not langs:
        return [], np.zeros((SLOTS, 0), np.float32)
    # a share by hash, and never more than sample_rows of it, also where a row repeats
    share = F.coalesce(*[F.when(F.col("lang") == x, F.lit(min(1.0, sample_rows / counts[x]))) for x in langs])
    drawn = F.xxhash64(*[F.col(c) for c in labelled.columns if c != "lang"])
    some = labelled.withColumn("_h", drawn).where(F.pmod("_h", F.lit(1_000_000)) < share * 1_000_000)
    sample = some.withColumn("_rank", F.row_number().over(Window.partitionBy("lang").orderBy("_h"))).where(F.col("_rank") <= sample_rows)
    rows = sample.select("lang", F.col("text").cast("binary")).mapInArrow(freeing(_counted), "lang string, slot int, n long").groupBy("lang", "slot").agg(F.sum("n").alias("n")).toPandas()
    table = np.full((SLOTS, len(langs)), 0.5)
    table[rows["slot"].to_numpy(np.int64), rows["lang"].map({x: k for k, x in enumerate(langs)}).to_numpy(np.int64)] += rows["n"].to_numpy(float)
    return langs, np.log(table / table.sum(axis=0)).astype(np.float32)


def _scored(shared, n_langs: int):
    """``text_ll``: mean log likelihood of a trigram times the text's tempered weight."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.ascontiguousarray(shared.value.T)
        for batch in batches:
            data, offsets = as_binary(batch.column("_text"))
            out = np.zeros((batch.num_rows, n_langs))
            letters = np.zeros(batch.num_rows, bool)
            for i, j in chunks(offsets):
                part, off = data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
                if len(part) < 3:
                    continue
                slots = trigram_slots(part)
                lo = np.minimum(off[:-1], len(slots))
                hi = np.clip(off[1:] - 2, lo, len(slots))
                n = hi - lo
                for k in range(n_langs):
                    total = np.r_[0.0, np.cumsum(table[k][slots], dtype=np.float64)]
                    out[i:j, k] = (total[hi] - total[lo]) / np.maximum(n, 1) * np.minimum(n / 3, TEXT_WEIGHT)
                alpha = np.r_[0, np.cumsum(((part | 32) - 97 < 26) | (part >= 128))]
                letters[i:j] = alpha[off[1:]] > alpha[off[:-1]]
            rest = [batch.column(k) for k, f in enumerate(batch.schema) if f.name != "_text"]
            names = [f.name for f in batch.schema if f.name != "_text"]
            lists = pa.ListArray.from_arrays(np.arange(0, out.size + 1, max(1, n_langs), dtype=np.int32)[: batch.num_rows + 1], out.ravel())
            yield pa.record_batch([*rest, lists, pa.array(letters)], names=[*names, "text_ll", "has_letter"])

    return run


def identify(docs: DataFrame, model: tuple[Sequence[str], np.ndarray], *, key: Column, text: Column, host: Column | None = None, declared: Column | None = None, suffix: Column | None = None, accept: float = 0.5) -> DataFrame:
    """One row per document: ``doc_id, lang_pred, posterior, text_lang, accepted``."""
    langs, table = list(model[0]), model[1]
    spark = docs.sparkSession
    none = F.lit(None).cast("string")
    rows = docs.select(
        key.cast("long").alias("doc_id"),
        (host if host is not None else none).cast("string").alias("host"),
        F.lower(F.regexp_extract((declared if declared is not None else none).cast("string"), r"^\s*([A-Za-z]*)", 1)).alias("declared"),
        (suffix if suffix is not None else none).cast("string").alias("suffix"),
        F.coalesce(text, F.lit("")).cast("binary").alias("_text"),
    ).withColumn("domain", F.when(F.size(F.split("host", r"\.")) > 2, F.regexp_extract("host", r"^[^.]*\.(.*)$", 1)).otherwise(F.col("host")))
    if not langs:
        return rows.select("doc_id", none.alias("lang_pred"), F.lit(0.0).alias("posterior"), none.alias("text_lang"), F.lit(False).alias("accepted"))
    shared = spark.sparkContext.broadcast(table)  # SLOTS x languages, whatever the corpus
    slim = written(rows.mapInArrow(freeing(_scored(shared, len(langs))), "doc_id long, host string, declared string, suffix string, domain string, text_ll array<double>, has_letter boolean"), "langid-text")
    verdict = F.array_position("text_ll", F.array_max("text_ll")).cast("int") - 1
    judged = slim.withColumn("best", verdict)
    # every level of evidence in one small aggregate: counts by text verdict
    counts = [F.sum((F.col("best") == k).cast("double")).alias(f"n{k}") for k in range(len(langs))]
    by = judged.groupBy("host", "domain", "suffix", "declared").agg(*counts)
    names = [f"n{k}" for k in range(len(langs))]
    sums = lambda cols: by.where(F.col(cols[0]).isNotNull()).groupBy(*cols).agg(*[F.sum(n).alias(n) for n in names])
    total = by.agg(*[F.coalesce(F.sum(n), F.lit(0.0)).alias(n) for n in names]).first()  # one row
    base = [(float(x) + 1.0) / (sum(map(float, total)) + len(names)) for x in total]

    def smoothed(frame: DataFrame, parent: Column, out: str) -> DataFrame:
        own = F.array(*names)
        size = F.aggregate(own, F.lit(0.0), lambda s, x: s + x)
        return frame.withColumn(out, F.zip_with(own, parent, lambda n, p: (n + F.lit(PRIOR_STRENGTH) * p) / (size + PRIOR_STRENGTH))).drop(*names)

    root = F.array(*[F.lit(x) for x in base])
    suffixes = smoothed(sums(["suffix"]), root, "p_suffix")
    domains = smoothed(sums(["domain", "suffix"]).join(suffixes, "suffix", "left") if suffix is not None else sums(["domain"]).withColumn("p_suffix", root), F.coalesce("p_suffix", root), "p_domain").select("domain", "p_domain").dropDuplicates(["domain"])
    hosts = smoothed(sums(["host", "domain"]).join(domains, "domain", "left"), F.coalesce("p_domain", root), "p_host").select("host", "p_host")
    # likelihood of the declared value: its count with a language over the language's count
    pairs = sums(["declared"])
    told = pairs.select("declared", F.array(*[F.log((F.col(n) + F.lit(0.5)) / F.lit(float(total[k]) + 1.0)) for k, n in enumerate(names)]).alias("l_declared"))
    joined = judged.join(hosts, "host", "left").join(told, "declared", "left")
    log_prior = F.transform(F.coalesce("p_host", root), lambda p: F.log(p))
    scores = F.zip_with("text_ll", log_prior, lambda a, b: a + b)
    joined = joined.withColumn("_s", scores).withColumn("_s", F.when(F.col("l_declared").isNull(), F.col("_s")).otherwise(F.zip_with("_s", "l_declared", lambda a, b: a + b)))
    joined = joined.withColumn("_top", F.array_max("_s"))
    weight = F.aggregate("_s", F.lit(0.0), lambda s, x: s + F.exp(x - F.col("_top")))
    name = F.array(*[F.lit(x) for x in langs])
    return joined.select(
        "doc_id",
        F.element_at(name, F.array_position("_s", F.col("_top")).cast("int")).alias("lang_pred"),
        (F.lit(1.0) / weight).alias("posterior"),
        F.element_at(name, F.col("best") + 1).alias("text_lang"),
        (F.col("has_letter") & (F.lit(1.0) / weight >= accept)).alias("accepted"),
    )


def identify_documents(docs: DataFrame, sample_rows: int = 2000, accept: float = 0.5) -> DataFrame:
    """``documents``: the source is the host and ``lang`` the declared language.

    The text models are trained on a bounded sample of the declared rows.
    """
    return identify(docs, train(docs, sample_rows), key=F.col("doc_id"), text=F.col("text"), host=F.col("source"), declared=F.col("lang"), accept=accept)


def held_out_accuracy(docs: DataFrame, sample_rows: int = 2000) -> DataFrame:
    """One row: rows of the half that the text models did not see, and the share whose text alone
    names the declared language."""
    half = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(2))
    known = docs.where("lang is not null and length(text) > 2")
    found = identify(known.where(half == 1), train(known.where(half == 0), sample_rows), key=F.col("doc_id"), text=F.col("text"))
    both = found.select("doc_id", "text_lang").join(known.where(half == 1).select(F.col("doc_id").cast("long").alias("doc_id"), "lang"), "doc_id")
    return both.agg(F.count("*").alias("rows"), F.avg((F.col("text_lang") == F.col("lang")).cast("double")).alias("accuracy"))


def page_columns() -> dict[str, Column]:
    """Evidence columns of ``pages``: visible text, host, declared language and address suffix."""
    bare = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1>", " "), r"(?s)<[^>]*>", " ")
    host = F.lower(F.regexp_extract("url", r"^[a-zA-Z]+://([^/:?#]+)", 1))
    return {"text": bare, "host": host, "declared": F.nullif(F.regexp_extract("html", r'(?i)<html[^>]*\blang="?([a-zA-Z]+)', 1), F.lit("")), "suffix": F.regexp_extract(host, r"\.([a-z]+)$", 1)}


def identify_pages(pages: DataFrame, labelled: DataFrame, sample_rows: int = 2000, accept: float = 0.5) -> DataFrame:
    """``pages``: all four kinds of evidence."""
    return identify(pages, train(labelled, sample_rows), key=F.col("page_id"), accept=accept, **page_columns())
