"""Secret findings with a random forest that removes false positives.

A finding is a white-space separated piece of at least ``MIN_LENGTH`` characters that
has a digit, or any piece of at least ``LEAST`` characters that a credential word
introduces: before it, or inside it before ``=`` or ``:``. Its features: length, character-class transitions, shares of digits,
capitals and hexadecimal digits, distinct characters, the share of its letters that
dictionary words cover (words in at least ``MIN_DOCS`` documents, counted over all
of them), path characters, and credential words in the neighbourhood. A forest,
fitted on a bounded sample of labelled findings, scores each one.

Labelled findings (``labelled``: the features and ``label``) come from ``label_findings``
where a table of known findings is at hand. Where none are given, formats label them:
keys of a known prefix and hexadecimal values assigned to a credential word, with or
without spaces and quotes, are secrets; card, phone, address and mail shapes and
everything else are not. The forest sees none of these rules, only the features;
``held_out`` tells how well it does on findings it was not fitted on. Out of scope are
values of several lines and values that white space separates.

Null texts have no finding. Repeated rows give repeated findings. Empty tables give
empty results. Further columns are ignored. DataFrame functions and the JVM's
forest only.
"""

from __future__ import annotations

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import row_key, written

MIN_LENGTH = 8
#: Least length of a piece that a credential word introduces.
LEAST = 4
MIN_DOCS = 3
#: Labelled findings that the forest is fitted on, at most about.
SAMPLE_ROWS = 20_000
_CREDENTIAL = r"(?i)(passw|pwd|token|secret|key|auth|credential)"
#: A credential word and its assignment, at the end of what stands before a value or inside a piece.
_ASKS = r"(?i)(passw|pwd|token|secret|key|auth|credential)[a-z_]*[\"']?\s*[=:]"
FEATURES = ["value_length", "transitions", "digit_share", "upper_share", "hex_share", "distinct_share", "coverage", "path_marks", "near_word", "assigned", "quoted"]


def findings(docs: DataFrame) -> DataFrame:
    """``_key, doc_id, pos, piece, before, before2`` of every finding."""
    words = F.split("text", r"\s+")
    rows = docs.select(row_key().alias("_key"), F.col("doc_id").cast("long").alias("doc_id"), words.alias("_w")).where(F.col("_w").isNotNull())
    found = F.filter(
        F.transform("_w", lambda w, i: F.when(((F.length(w) >= MIN_LENGTH) & w.rlike("[0-9]")) | ((F.length(w) >= LEAST) & (w.rlike(_ASKS + ".") | F.concat_ws(" ", F.get("_w", i - 2), F.get("_w", i - 1)).rlike(_ASKS + r"[\"']?$"))), F.struct(i.cast("int").alias("pos"), w.alias("piece"), F.coalesce(F.get("_w", i - 1), F.lit("")).alias("before"), F.coalesce(F.get("_w", i - 2), F.lit("")).alias("before2")))),
        lambda x: x.isNotNull(),
    )
    return rows.select("_key", "doc_id", F.explode(found).alias("x")).select("_key", "doc_id", "x.pos", "x.piece", "x.before", "x.before2")


def dictionary(docs: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """Words of letters only that occur in at least ``min_docs`` documents."""
    words = docs.select(F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+"))).alias("word")).where(F.length("word") >= 3)
    return words.groupBy("word").agg(F.count("*").alias("docs")).where(F.col("docs") >= min_docs).select("word")


def _share(value: Column, pattern: str) -> Column:
    return F.length(F.regexp_replace(value, pattern, "")) / F.length(value)


def described(found: DataFrame, words: DataFrame) -> DataFrame:
    """Findings with ``value`` (the piece without its label and punctuation) and the features."""
    value = F.regexp_extract("piece", r"([A-Za-z0-9+/_.@\-]{4,})[^A-Za-z0-9]*$", 1)
    rows = found.withColumn("value", F.when(value != "", value).otherwise(F.col("piece")))
    classes = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace("value", "[a-z]", "l"), "[A-Z]", "u"), "[0-9]", "0"), "[^lu0]", "s")
    near = F.concat_ws(" ", "before2", "before", F.expr("substring(piece, 1, length(piece) - length(value))"))
    rows = (
        rows.withColumn("value_length", F.length("value").cast("double"))
        .withColumn("transitions", ((F.length(F.regexp_replace(classes, r"(.)\1+", "$1")) - 1) / F.length("value")).cast("double"))
        .withColumn("digit_share", _share(F.col("value"), "[^0-9]"))
        .withColumn("upper_share", _share(F.col("value"), "[^A-Z]"))
        .withColumn("hex_share", _share(F.col("value"), "[^0-9a-fA-F]"))
        .withColumn("distinct_share", F.size(F.array_distinct(F.split("value", ""))) / F.length("value"))
        .withColumn("path_marks", F.length(F.regexp_replace("piece", r"[^/\\.@:]", "")).cast("double"))
        .withColumn("near_word", near.rlike(_CREDENTIAL).cast("double"))
        .withColumn("assigned", (near.rlike(r"[=:]\s*[\"']?$") | F.col("piece").rlike("[A-Za-z_]=")).cast("double"))
        .withColumn("quoted", F.col("piece").rlike("^[\"']").cast("double"))
    )
    runs = rows.select("_key", "pos", F.explode(F.split(F.lower("value"), r"[^\p{L}]+")).alias("word")).where(F.length("word") >= 3).distinct()
    covered = runs.join(words, "word").groupBy("_key", "pos").agg(F.sum(F.length("word")).alias("_covered"))
    joined = rows.join(covered, ["_key", "pos"], "left")
    return joined.withColumn("coverage", F.coalesce(F.col("_covered"), F.lit(0)) / F.length("value")).drop("_covered")


def format_label(rows: DataFrame) -> DataFrame:
    """Label findings by shape: known key prefixes and assigned hexadecimal values are secrets."""
    known = F.col("piece").rlike(r"AKIA[0-9A-Z]{16}") | F.col("piece").rlike(r"(?i)(password|token|secret|api_?key)[\"']?[=:][\"']?[0-9a-f]{8,}")
    told = (F.col("before") == "=") & F.lower("before2").rlike("^[^a-z]*token$") & F.col("piece").rlike("(?i)\"[0-9a-f]{20,}\"")
    return rows.withColumn("label", (known | told).cast("double"))


def label_findings(rows: DataFrame, known: DataFrame) -> DataFrame:
    """Findings with ``label`` from a table of judged ones, ``doc_id, pos, secret``; the others are left out."""
    judged = known.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("pos").cast("int").alias("pos"), F.col("secret").cast("double").alias("label"))
    return rows.join(judged.dropDuplicates(["doc_id", "pos"]), ["doc_id", "pos"])


def held_out(labelled: DataFrame, parts: int = 5, threshold: float = 0.5, **options: int) -> DataFrame:
    """One row: findings, ``precision`` and ``recall`` on one part of the labelled findings, chosen by
    document, by a forest that was fitted on the others."""
    own = F.pmod(F.xxhash64("_key", F.lit(5)), F.lit(parts)) == 0
    model = fit(labelled.where(~own), **options)
    if model is None:
        raise ValueError("the labelled findings need both labels")
    scored = model.transform(VectorAssembler(inputCols=FEATURES, outputCol="features").transform(labelled.where(own)))
    said, true = vector_to_array("probability")[1] >= threshold, F.col("label") == 1
    n = lambda c: F.sum(c.cast("long"))
    return scored.agg(F.count("*").alias("findings"), (n(said & true) / n(said)).alias("precision"), (n(said & true) / n(true)).alias("recall"))


def fit(labelled: DataFrame, sample_rows: int = SAMPLE_ROWS, trees: int = 20, depth: int = 6) -> RandomForestClassificationModel | None:
    """A forest on at most about ``sample_rows`` labelled findings (chosen by hash); None without both labels."""
    totals = {r.label: r.n for r in labelled.groupBy("label").agg(F.count("*").alias("n")).collect()}  # two rows
    if len(totals) < 2:
        return None
    share = F.coalesce(*[F.when(F.col("label") == k, F.lit(min(1.0, sample_rows / 2 / n))) for k, n in sorted(totals.items())])
    sample = labelled.where(F.pmod(F.xxhash64("piece", "pos", "_key"), F.lit(1_000_000)) < share * 1_000_000)
    assembled = VectorAssembler(inputCols=FEATURES, outputCol="features").transform(sample).select("features", "label")
    return RandomForestClassifier(numTrees=trees, maxDepth=depth, seed=7, labelCol="label", featuresCol="features").fit(assembled)


def scan(docs: DataFrame, labelled: DataFrame | None = None, threshold: float = 0.5) -> DataFrame:
    """Findings ``doc_id, pos, value_sha256, value_length, probability, is_secret``.

    The value itself stays out of the result. ``labelled`` has the features and ``label``.
    """
    rows = written(described(findings(docs), dictionary(docs)), "secret-findings")
    model = fit(labelled if labelled is not None else format_label(rows))
    if model is None:
        scored = rows.withColumn("probability", F.lit(0.0))
    else:
        vectors = VectorAssembler(inputCols=FEATURES, outputCol="features").transform(rows)
        scored = model.transform(vectors).withColumn("probability", vector_to_array("probability")[1])
    return scored.select("doc_id", "pos", F.sha2(F.col("value").cast("binary"), 256).alias("value_sha256"), F.col("value_length").cast("long").alias("value_length"), "probability", (F.col("probability") >= threshold).alias("is_secret"))
