"""Cross-site boilerplate lines by distinct-site spread.

Every line (trimmed, not empty) is known by hash and length. Its sites go into a
HyperLogLog sketch, which partial and final aggregation merge. A line whose estimate
is clear of the threshold is decided by the sketch; a line near it gets an exact
distinct count. Lines on at least ``min_sites`` sites leave the documents: all of
them, in every document, also one that consists of them (it becomes empty).

With ``copies_whole`` (the pipeline) a text that has no other lines and that another
id has too stays whole: it is a copy for near-duplicate removal, which keeps one.

A line that very many documents hold is no group anywhere: sketches combine before
they are exchanged, and when lines look their verdict up, every line is spread over
``SALTS`` parts by its document, and the few spread lines are repeated for each part.

Null sites are one site. A null text stays null with no lines; an empty text has
one empty line. A row is known by its id and a hash of its text; repeated rows have
the same result. Empty tables give empty results. Further columns pass through;
``n_lines`` and ``n_removed`` are replaced if they exist. DataFrame functions only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import doc_key, text_hash

#: Relative standard errors of the sketch (1.04 / sqrt(2**12)) that count as near.
NEAR_ERRORS = 6
#: Parts over which the rows of one line are dealt.
SALTS = 16


def line_rows(docs: DataFrame) -> DataFrame:
    """``_key, _th, site, pos, h, len`` of every line that is not blank."""
    split = docs.select(doc_key().alias("_key"), text_hash().alias("_th"), F.coalesce(F.col("source").cast("string"), F.lit("")).alias("site"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    trimmed = split.select("_key", "_th", "site", "pos", F.trim("line").alias("line")).where("line <> ''")
    return trimmed.select("_key", "_th", "site", "pos", F.xxhash64("line").alias("h"), F.length("line").alias("len"))


def salted_semi(lines: DataFrame, wanted: DataFrame) -> DataFrame:
    """``lines`` whose ``h, len`` is in ``wanted``, without one task for a frequent line."""
    dealt = lines.withColumn("_salt", F.pmod(F.xxhash64("_key", "_th", "pos"), F.lit(SALTS)).cast("int"))
    each = wanted.select("h", "len", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_salt"))
    return dealt.join(each, ["h", "len", "_salt"], "left_semi").drop("_salt")


def spread_lines(lines: DataFrame, min_sites: int, lg_k: int = 12) -> DataFrame:
    """Keys ``h, len`` of lines on at least ``min_sites`` distinct sites."""
    estimated = lines.groupBy("h", "len").agg(F.hll_sketch_agg("site", lg_k).alias("sketch")).select("h", "len", F.hll_sketch_estimate("sketch").alias("sites"))
    error = NEAR_ERRORS * 1.04 / 2 ** (lg_k / 2)
    low, high = int(min_sites * (1 - error)) - 1, int(min_sites * (1 + error)) + 1
    wide = estimated.where(F.col("sites") >= low)
    sure = wide.where(F.col("sites") > high).select("h", "len")
    near = wide.where(F.col("sites") <= high).select("h", "len")
    exact = salted_semi(lines, near).groupBy("h", "len").agg(F.countDistinct("site").alias("sites"))
    return sure.unionByName(exact.where(F.col("sites") >= min_sites).select("h", "len"))


def copied_texts(docs: DataFrame) -> DataFrame:
    """``_key, _th`` of documents whose text another id has too, with ``_copy`` true."""
    texts = docs.select(doc_key().alias("_key"), text_hash().alias("_th"), F.unhex(F.sha2("text", 256)).alias("_sha")).where("_sha is not null")
    shared = texts.groupBy("_sha").agg(F.min("_key").alias("_least"), F.max("_key").alias("_most")).where("_least < _most")
    return texts.join(shared, "_sha", "left_semi").select("_key", "_th").distinct().withColumn("_copy", F.lit(True))


def remove_boilerplate(docs: DataFrame, min_sites: int = 8, copies_whole: bool = False) -> DataFrame:
    """``docs`` with cleaned ``text`` and the columns ``n_lines`` and ``n_removed``."""
    docs = docs.drop("n_lines", "n_removed")
    lines = line_rows(docs)
    found = salted_semi(lines, spread_lines(lines, min_sites)).groupBy("_key", "_th").agg(F.collect_set("pos").alias("_hits"))
    joined = docs.withColumn("_key", doc_key()).withColumn("_th", text_hash()).join(found, ["_key", "_th"], "left").withColumn("_lines", F.split("text", "\n"))
    size = lambda rows: F.aggregate(rows, F.lit(0), lambda total, x: total + F.length(F.trim(x)))
    kept = joined.withColumn("_kept", F.when(F.col("_hits").isNotNull(), F.filter("_lines", lambda _, i: ~F.array_contains("_hits", i))))
    cut = F.col("_kept").isNotNull()
    if copies_whole:
        kept = kept.join(copied_texts(docs), ["_key", "_th"], "left")
        cut = cut & ((size(F.col("_kept")) > 0) | F.col("_copy").isNull())
    marked = kept.withColumn("_cut", cut)
    return (
        marked.withColumn("text", F.when(F.col("_cut"), F.array_join("_kept", "\n")).otherwise(F.col("text")))
        .withColumn("n_lines", F.when(F.col("_lines").isNull(), 0).otherwise(F.size("_lines")).cast("long"))
        .withColumn("n_removed", F.when(F.col("_cut"), F.size("_lines") - F.size("_kept")).otherwise(0).cast("long"))
        .select(*docs.columns, "n_lines", "n_removed")
    )


def oracle(min_sites: int = 8) -> str:
    """DuckDB SQL of the digest that the registered query returns."""
    return f"""
WITH l AS (
  SELECT doc_id, coalesce(source, '') AS site, unnest(string_split(text, chr(10))) AS line,
         generate_subscripts(string_split(text, chr(10)), 1) AS pos
  FROM documents),
s AS (SELECT trim(line) AS t FROM l WHERE trim(line) <> '' GROUP BY 1 HAVING count(DISTINCT site) >= {min_sites}),
d AS (
  SELECT doc_id, count(*) AS n_lines, count(s.t) AS hits,
         coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE s.t IS NULL), '') AS kept
  FROM l LEFT JOIN s ON trim(l.line) = s.t GROUP BY doc_id)
SELECT o.doc_id, CAST(coalesce(d.n_lines, 0) AS BIGINT) AS n_lines, CAST(coalesce(d.hits, 0) AS BIGINT) AS n_removed,
       md5(CASE WHEN d.hits > 0 THEN d.kept ELSE o.text END) AS kept_md5
FROM documents o LEFT JOIN d USING (doc_id)
"""
