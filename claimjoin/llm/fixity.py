"""Merkle fixity audit of WARC replicas.

Pages become WARC records at exact offsets of archive files; a file holds the
records of one range of page ids, so files are independent tasks. A leaf is the
digest of a record's offset, length and bytes; ``FANOUT`` neighbours make an inner node,
the digest of its offset range and its children, up to the file's root, and file
roots make the nodes above them, up to one root. Both replicas' trees are built to
the greater one's height, and compared from the root down: of each level only
children of mismatching nodes are looked at, so an intact branch is never opened.

Only digests, lengths and ids are exchanged; record bytes stay where they are read.

Null urls and bodies are empty ones. A null page id stays null in the result; such
records are spread over files below 0 by a hash of their content, so they are no one
file. Negative ids have files below 0 too. Repeated ids get a record each, in the order
of their content. An empty archive has no node. Further columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import written

FANOUT = 16
PAGES_PER_FILE = 1024


#: Files over which records without an id are spread.
LOOSE_FILES = 1 << 20


def _plain(pages: DataFrame, pages_per_file: int) -> DataFrame:
    """``page_id, file_no, place, record, length``: the exact bytes of every record; ``place`` orders a file."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.coalesce("url", F.lit("")).alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    head = F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Target-URI: "),
        "url",
        F.lit("\r\nWARC-Record-ID: <urn:page:"),
        F.coalesce(F.col("page_id").cast("string"), F.lit("-1")),
        F.lit(">\r\nContent-Length: "),
        F.octet_length("html").cast("string"),
        F.lit("\r\n\r\n"),
    )
    loose = F.lit(-1) - F.pmod(F.xxhash64("url", "html"), F.lit(LOOSE_FILES))
    file_no = F.coalesce(F.floor(F.col("page_id") / pages_per_file).cast("long"), loose)
    rows = rows.select("page_id", file_no.alias("file_no"), F.concat(head, "html", F.lit("\r\n\r\n")).cast("binary").alias("record"))
    return rows.withColumn("length", F.octet_length("record").cast("long"))


def _placed(rows: DataFrame, by: str) -> DataFrame:
    """``record_no`` and ``offset`` in each file, in the order of page id, length and ``by``."""
    order = Window.partitionBy("file_no").orderBy("page_id", "length", by)
    return rows.withColumn("record_no", (F.row_number().over(order) - 1).cast("long")).withColumn("offset", F.sum("length").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("length"))


def records(pages: DataFrame, pages_per_file: int = PAGES_PER_FILE) -> DataFrame:
    """``file_no, record_no, page_id, offset, length, record`` (record: the exact bytes)."""
    rows = _placed(_plain(pages, pages_per_file).withColumn("digest", F.sha2("record", 256)), "digest")
    return rows.select("file_no", "record_no", "page_id", "offset", "length", "record")


def leaves(archive: DataFrame) -> DataFrame:
    """Leaves of the records of an archive: ``file_no, record_no, page_id, offset, length, digest``."""
    return _leaf(archive.select("file_no", "record_no", "page_id", "offset", "length", F.sha2("record", 256).alias("digest")))


def _leaf(rows: DataFrame) -> DataFrame:
    """The digest of a record with its place: the same bytes elsewhere are another leaf."""
    return rows.withColumn("digest", F.sha2(F.concat_ws(":", F.col("offset").cast("string"), F.col("length").cast("string"), "digest"), 256))


def heights(leaf: DataFrame) -> tuple[int, int, int] | None:
    """Greatest record number, and least and greatest file number."""
    most, low, high = leaf.agg(F.max("record_no"), F.min("file_no"), F.max("file_no")).first()
    return None if low is None else (most, low, high)


def tree(leaf: DataFrame, span: tuple[int, int, int] | None = None) -> list[DataFrame]:
    """Levels of nodes ``file_no, node, start, end, digest``, leaves first; above a file's root ``file_no``
    is null and ``node`` numbers the ranges of files. The last level is the root. ``span`` (of
    ``heights``) sets the height; it must cover the tree's own."""
    levels = [leaf.select("file_no", F.col("record_no").alias("node"), F.col("offset").alias("start"), (F.col("offset") + F.col("length")).alias("end"), "digest")]
    told = lambda x: F.concat(x["node"].cast("string"), F.lit(":"), x["digest"], F.lit(";"))
    joined = F.sha2(F.concat(F.min("start").cast("string"), F.lit("-"), F.max("end").cast("string"), F.lit(";"), F.concat_ws("", F.transform(F.array_sort(F.collect_list(F.struct("node", "digest"))), told))), 256)
    made = [F.min("start").alias("start"), F.max("end").alias("end"), joined.alias("digest")]

    def up(level: DataFrame) -> DataFrame:
        return written(level.withColumn("_p", F.floor(F.col("node") / FANOUT).cast("long")).groupBy("file_no", F.col("_p")).agg(*made).withColumnRenamed("_p", "node"), "fixity-level")

    span = span or heights(leaf)
    if span is None:
        return levels
    most, low, high = span
    reach = 1
    while reach == 1 or reach <= most:  # enough levels for the longest file, whatever its repeated ids
        levels.append(up(levels[-1]))
        reach *= FANOUT
    # files are counted from the first one, so that ranges of them meet in one root
    roots = levels[-1].groupBy("file_no").agg(*made).select(F.lit(None).cast("long").alias("file_no"), (F.col("file_no") - low).alias("node"), "start", "end", "digest")
    levels.append(written(roots, "fixity-level"))
    high -= low
    while high > 0:
        levels.append(up(levels[-1]))
        high //= FANOUT
    return levels


def _differing(a: DataFrame, b: DataFrame) -> DataFrame:
    keys = [F.col("a.file_no").eqNullSafe(F.col("b.file_no")), F.col("a.node") == F.col("b.node")]
    both = a.alias("a").join(b.alias("b"), keys, "full_outer")
    return both.where(~F.col("a.digest").eqNullSafe(F.col("b.digest"))).select(F.coalesce("a.file_no", "b.file_no").alias("file_no"), F.coalesce("a.node", "b.node").alias("node"))


def audit(mine: DataFrame, theirs: DataFrame, pages_per_file: int = PAGES_PER_FILE) -> DataFrame:
    """Records that differ: ``page_id, file_no, record_no, offset, length, fault``
    (``corrupt``, ``missing`` in the second replica, or ``extra`` there).

    Inputs are leaves of two replicas, whose files may have any number of pages
    (``pages_per_file`` is only what they were made with): the trees' height follows from
    the leaves. Equal roots end the audit after one comparison.
    """
    mine, theirs = written(mine, "fixity-a"), written(theirs, "fixity-b")
    sizes = [x for x in (heights(mine), heights(theirs)) if x is not None]
    if len(sizes) < 2:  # one replica is empty: there is no tree to descend
        return _leaf_faults(mine, theirs, None)
    span = (max(x[0] for x in sizes), min(x[1] for x in sizes), max(x[2] for x in sizes))
    a, b = tree(mine, span), tree(theirs, span)
    bad = None
    for level in range(len(a) - 1, 0, -1):
        x, y = a[level], b[level]
        if bad is not None:
            x, y = (_children(f, bad, span[1]) for f in (x, y))
        bad = written(_differing(x, y), "fixity-bad")
    return _leaf_faults(mine, theirs, bad)


def _children(level: DataFrame, bad: DataFrame, first_file: int) -> DataFrame:
    """Nodes below the mismatching ones: of a file's inner nodes, of its root, or of ranges of files.

    ``_k`` names a parent: a file and a number, or no file for what stands above files.
    """
    above = F.floor(F.col("node") / FANOUT).cast("long")
    name = lambda file, node: F.concat_ws("/", F.coalesce(file.cast("string"), F.lit("-")), node.cast("string"))
    of_root = name(F.lit(None).cast("long"), F.coalesce(F.col("file_no") - first_file, above))
    parents = bad.select(name(F.col("file_no"), F.col("node")).alias("_k")).distinct()
    return level.withColumn("_k", F.explode(F.array_distinct(F.array(name(F.col("file_no"), above), of_root)))).join(parents, "_k").select("file_no", "node", "digest").distinct()


def _leaf_faults(mine: DataFrame, theirs: DataFrame, bad: DataFrame | None) -> DataFrame:
    if bad is not None:
        lowest = bad.select("file_no", F.col("node").alias("_n"))
        cut = lambda f: f.withColumn("_n", F.floor(F.col("record_no") / FANOUT).cast("long")).join(lowest, ["file_no", "_n"], "left_semi").drop("_n")
        mine, theirs = cut(mine), cut(theirs)
    both = mine.alias("a").join(theirs.alias("b"), ["file_no", "record_no"], "full_outer").where(~F.col("a.digest").eqNullSafe(F.col("b.digest")))
    fault = F.when(F.col("b.digest").isNull(), "missing").when(F.col("a.digest").isNull(), "extra").otherwise("corrupt")
    pick = lambda c: F.coalesce(f"a.{c}", f"b.{c}").alias(c)
    return both.select(pick("page_id"), "file_no", "record_no", pick("offset"), pick("length"), fault.alias("fault"))


def _faulty(rows: DataFrame, every: int, lost: int) -> DataFrame:
    middle = F.floor(F.col("length") / 2).cast("int")
    flipped = F.concat(F.substring("record", F.lit(1), middle), F.when(F.substring("record", middle + 1, F.lit(1)) == F.lit(b"#"), F.lit(b"$")).otherwise(F.lit(b"#")), F.substring("record", middle + 2, F.col("length").cast("int")))
    hit = F.coalesce(F.pmod("page_id", F.lit(every)) == 7, F.lit(False))
    kept = F.coalesce(F.pmod("page_id", F.lit(lost)) != 3, F.lit(True))
    return rows.withColumn("_kept", kept).withColumn("record", F.when(hit, flipped).otherwise(F.col("record")))


def faulty_replica(archive: DataFrame, every: int = 101, lost: int = 977) -> DataFrame:
    """A replica with planted faults: of every ``every``-th page one byte changed, every ``lost``-th record lost."""
    return _faulty(archive, every, lost).where("_kept").drop("_kept")


def planted_audit(pages: DataFrame, every: int = 101, lost: int = 977) -> DataFrame:
    """Audit of ``pages`` as an archive against its replica with planted faults.

    Both replicas' digests are taken where a page is read; places follow from lengths.
    """
    rows = _plain(pages, PAGES_PER_FILE).withColumn("digest", F.sha2("record", 256))
    rows = _faulty(rows, every, lost).withColumn("_theirs", F.sha2("record", 256)).drop("record")
    placed = written(_placed(rows, "digest"), "fixity-places")
    keep = ["file_no", "record_no", "page_id", "offset", "length"]
    theirs = placed.where("_kept").select(*keep, F.col("_theirs").alias("digest"))
    return audit(_leaf(placed.select(*keep, "digest")), _leaf(theirs))


def oracle(every: int = 101, lost: int = 977) -> str:
    """DuckDB SQL of the planted audit."""
    return f"""
WITH r AS (
  SELECT page_id, page_id // {PAGES_PER_FILE} AS file_no,
         octet_length(encode('WARC/1.1' || chr(13) || chr(10) || 'WARC-Type: resource' || chr(13) || chr(10) || 'WARC-Target-URI: ' || coalesce(url, '') || chr(13) || chr(10) || 'WARC-Record-ID: <urn:page:' || page_id || '>' || chr(13) || chr(10) || 'Content-Length: ' || octet_length(encode(coalesce(html, ''))) || chr(13) || chr(10) || chr(13) || chr(10) || coalesce(html, '') || chr(13) || chr(10) || chr(13) || chr(10))) AS length
  FROM pages),
o AS (
  SELECT *, row_number() OVER w - 1 AS record_no, sum(length) OVER (PARTITION BY file_no ORDER BY page_id ROWS UNBOUNDED PRECEDING) - length AS "offset"
  FROM r WINDOW w AS (PARTITION BY file_no ORDER BY page_id))
SELECT page_id, CAST(file_no AS BIGINT) AS file_no, CAST(record_no AS BIGINT) AS record_no, CAST("offset" AS BIGINT) AS "offset", CAST(length AS BIGINT) AS length,
       CASE WHEN page_id % {lost} = 3 THEN 'missing' ELSE 'corrupt' END AS fault
FROM o WHERE page_id % {lost} = 3 OR page_id % {every} = 7
"""


def write_archive(archive: DataFrame, path: str) -> None:
    """One WARC file of records in offset order for each ``file_no``, as rows of a binary table."""
    whole = archive.groupBy("file_no").agg(F.array_sort(F.collect_list(F.struct("offset", "record"))).alias("r"))
    whole.select("file_no", F.aggregate("r", F.lit(b"").cast("binary"), lambda s, x: F.concat(s, x["record"])).alias("content")).write.parquet(path)


_HEAD = re.compile(rb"WARC/1\.[01]\r\n(.*?)\r\n\r\n", re.S)


def _parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out: list[tuple] = []
        for number, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            at, n = 0, 0
            while m := _HEAD.match(data, at):
                fields = dict(x.split(b": ", 1) for x in m[1].split(b"\r\n"))
                end = m.end() + int(fields[b"Content-Length"])
                page = int(fields[b"WARC-Record-ID"].rpartition(b":")[2].rstrip(b">"))
                out.append((number, n, page, at, end + 4 - at, fields[b"WARC-Target-URI"].decode(), data[m.end() : end].decode()))
                at, n = end + 4, n + 1
        cols = list(zip(*out, strict=True)) or [()] * 7
        types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=["file_no", "record_no", "page_id", "offset", "length", "url", "html"])


def read_archive(files: DataFrame) -> DataFrame:
    """Records of archive files ``file_no, content``."""
    return files.select("file_no", "content").mapInArrow(_parsed, "file_no long, record_no long, page_id long, offset long, length long, url string, html string")
