"""Document fingerprints by winnowing.

The grams are ``GRAM`` consecutive characters (all characters if a text has fewer), in
any script; a run of white space counts as one space. Of every window of ``WINDOW``
grams the least hash is kept, the rightmost one on ties, with its position; so any
passage of ``GRAM + WINDOW - 1`` characters that two texts share leaves them a common
fingerprint. An edit keeps half of its text, so from twice that length on it is never
wholly unlike; a shorter text may be. Window minima take log2(``WINDOW``) pairwise
passes over the hash array, not one scan for each window.

A null text counts as empty and has the single gram of no characters, so no
likeness is undefined. Repeated rows have the same result; the next document of a
row is the one with the next greater id (of several texts of that id the one with the
least hash), after the last the first, and a row with a null id takes its place by a
hash of its text. Empty tables give empty results; further columns are ignored.
DataFrame functions only.
"""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import doc_key, text_hash

GRAM = 8
#: A power of two.
WINDOW = 16
_HIGH = 0x7FFFFFFF00000000
_LOW = 0x7FFFFFFF


def let(value: Column, use) -> Column:
    """``use(value)`` with the value computed once for a row, also where ``use`` reads it for every element.

    A column that a lambda reads may be inlined there and computed anew each time; a lambda's own variable is not.
    """
    return F.get(F.transform(F.array(value), use), F.lit(0))


def collapsed(text: Column) -> Column:
    return F.regexp_replace(text, r"\s+", " ")


def grams(text: Column, shift: Column | None = None) -> tuple[Column, Column]:
    """Columns to add one after the other: characters as four bytes each, then gram values
    (whose places begin at ``shift``). ``text`` is collapsed here, which leaves a collapsed one as it is.

    A gram value has 31 hash bits above a position that counts down, so that its
    minimum is the least hash and, on ties, the rightmost place. Characters of equal
    width make a gram a slice at a known place, whatever its distance from the start.
    """
    chars = F.encode(text if shift is not None else collapsed(text), "UTF-32")
    base = F.lit(_LOW) if shift is None else F.lit(_LOW) - shift

    def value(b: Column, top: Column, i: Column) -> Column:
        gram = F.xxhash64(F.substring(b, F.shiftleft(i, 2) + 1, F.lit(4 * GRAM)))
        return gram.bitwiseAND(F.lit(_HIGH)).bitwiseOR((top - i).cast("long"))

    last = F.greatest(F.lit(0), F.shiftright(F.length("_words"), 2) - GRAM)
    each = lambda b, top: F.transform(F.sequence(F.lit(0), last), lambda i: value(b, top, i))
    if shift is None:
        return chars, let(F.col("_words"), lambda b: each(b, base))
    return chars, let(F.col("_words"), lambda b: let(base, lambda top: each(b, top)))


def winnowed(rows: DataFrame, text: str, out: str, shift: str | None = None) -> DataFrame:
    """Add ``out``: the selected gram values of ``text`` in order of place. With ``shift``,
    ``text`` is collapsed already and its places begin there."""
    chars, values = grams(F.coalesce(F.col(text), F.lit("")), None if shift is None else F.col(shift))

    def least(m: Column, step: int) -> Column:
        """Minima over twice ``step`` neighbours of those over ``step``."""
        return F.zip_with(m, F.slice(m, F.lit(1 + step), F.greatest(F.lit(0), F.size(m) - step)), lambda a, b: F.least(a, b))

    def windows(m: Column, grams_: Column, step: int = 1) -> Column:
        if step < WINDOW:
            return let(least(m, step), lambda x: windows(x, grams_, 2 * step))
        return F.array_distinct(F.slice(m, F.lit(1), F.greatest(F.lit(1), grams_ - (WINDOW - 1))))

    # one expression: no array is laid out as a row's column between the passes
    return rows.withColumn("_words", chars).withColumn(out, let(values, lambda v: windows(v, F.size(v)))).drop("_words")


def hashes(values: Column) -> Column:
    return F.array_distinct(F.transform(values, lambda v: F.shiftright(v, 32).cast("int")))


def positions(values: Column) -> Column:
    """Selected ``(hash, position)`` pairs, for locating shared passages."""
    return F.transform(values, lambda v: F.struct(F.shiftright(v, 32).cast("int").alias("hash"), (F.lit(_LOW) - v.bitwiseAND(F.lit(_LOW))).cast("int").alias("position")))


def printed(values: Column) -> Column:
    """The fingerprint as one string: hash and position of every selected gram."""
    return F.array_join(F.transform(values, lambda v: F.lower(F.hex(v))), ".")


def likeness(a: str, b: str) -> Column:
    """Jaccard likeness of two hash sets, 0 to 1."""
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def fingerprints(docs: DataFrame) -> DataFrame:
    """``docs`` with ``fingerprint`` (hash and position pairs)."""
    return winnowed(docs, "text", "_fp").withColumn("fingerprint", positions(F.col("_fp"))).drop("_fp")


#: Parts of the id order for each shuffle partition.
PARTS = 4


def first_ids(docs: DataFrame) -> list[int]:
    """The least id of every part of the id order, ascending: ``PARTS`` numbers a shuffle partition at most."""
    parts = PARTS * max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ids = docs.select(doc_key().alias("_key")).repartitionByRange(parts, "_key")
    return sorted(r[1] for r in ids.groupBy(F.spark_partition_id()).agg(F.min("_key")).collect()) or [0]


def beside_next(rows: DataFrame, firsts: list[int]) -> DataFrame:
    """``rows`` (``_key``, ``_th``) dealt so that the next id's rows are in the same part: ``part``
    and ``place``, the order in it. The first id of a part is there and, as ``guest``, at the end of the part before."""
    starts = F.array(*[F.lit(x).cast("long") for x in firsts])
    part = F.size(F.filter(starts, lambda b: b <= F.col("_key"))) - 1
    rows = rows.withColumn("_part", part)
    key = F.col("_key").cast("decimal(20,0)")
    own = F.struct(F.col("_part").alias("part"), key.alias("place"), F.lit(False).alias("guest"))
    before = F.pmod(F.col("_part") - 1, F.lit(max(1, len(firsts))))
    last = F.lit(Decimal(1 << 63)).cast("decimal(20,0)")  # beyond every id
    lent = F.struct(before.alias("part"), F.when(F.col("_part") == 0, last).otherwise(key).alias("place"), F.lit(True).alias("guest"))
    both = F.when(F.array_contains(starts, F.col("_key")), F.array(own, lent)).otherwise(F.array(own))
    return rows.withColumn("_to", F.explode(both)).select("*", "_to.*").drop("_to", "_part")


def compare_with_edits(docs: DataFrame) -> DataFrame:
    """Fingerprints of each text and of its edit, with likenesses; see the query's contract.

    Texts are exchanged once, into parts of the id order, where each one stands before
    its next. The edit begins as the text does, so what the text's windows selected
    there is taken over, and only the windows that reach into the lent half are computed.
    """
    reach = GRAM + WINDOW - 1
    texts = docs.select("doc_id", doc_key().alias("_key"), text_hash().alias("_th"), F.coalesce("text", F.lit("")).alias("_text"))
    rows = beside_next(texts, first_ids(docs)).repartition("part").sortWithinPartitions("part", F.desc("place"), F.desc("_th"))
    rows = winnowed(rows, "_text", "_fp").withColumn("_set", hashes(F.col("_fp")))
    rows = rows.withColumn("_next", F.expr("last(struct(doc_id, _text, _set)) over (partition by part order by place desc range between unbounded preceding and 1 preceding)"))
    rows = rows.where("not guest").withColumn("n_chars", F.length("_text").cast("long")).withColumn("_half", F.floor(F.col("n_chars") / 2).cast("int"))
    rows = rows.withColumn("_head", F.substring(F.col("_text"), F.lit(1), F.col("n_chars").cast("int") - F.col("_half")))
    rows = rows.withColumn("_lent", F.substring(F.col("_next._text"), F.lit(1), F.col("_half"))).drop("_text")
    rows = rows.withColumn("edited_sha256", F.sha2(F.concat("_head", "_lent").cast("binary"), 256))
    rows = rows.withColumn("_head", collapsed(F.col("_head"))).withColumn("_c", F.length("_head"))
    rows = rows.withColumn("_shift", F.greatest(F.lit(0), F.col("_c") - (reach - 1)))
    rows = rows.withColumn("_tail", collapsed(F.concat(F.substring(F.col("_head"), F.col("_shift") + 1, F.lit(reach)), "_lent"))).drop("_head", "_lent")
    rows = winnowed(rows, "_tail", "_new", "_shift")
    # the last window inside the head, and all that was selected up to its minimum
    low = lambda v: v.bitwiseAND(F.lit(_LOW))
    head = F.struct(F.col("_fp").alias("fp"), (F.lit(_LOW) - (F.col("_c") - GRAM)).alias("least"), (F.lit(_LOW) - (F.col("_c") - reach)).alias("most"))
    taken = let(head, lambda x: let(low(F.array_min(F.filter(x["fp"], lambda v: low(v).between(x["least"], x["most"])))), lambda least: F.filter(x["fp"], lambda v: low(v) >= least)))
    kept = F.when(F.col("_c") >= reach, taken).otherwise(F.array().cast("array<long>"))
    new = F.when((F.col("_shift") > 0) & (F.length("_tail") < reach), F.array().cast("array<long>")).otherwise(F.col("_new"))
    rows = rows.withColumn("_efp", F.array_distinct(F.concat(kept, new))).withColumn("_eset", hashes(F.col("_efp"))).withColumn("_next_set", F.col("_next._set"))
    return rows.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        printed(F.col("_fp")).alias("fingerprint"),
        printed(F.col("_efp")).alias("edited_fingerprint"),
        likeness("_set", "_eset").alias("near_edited"),
        likeness("_set", "_next_set").alias("near_next"),
        F.col("_next.doc_id").alias("next_id"),
    )
