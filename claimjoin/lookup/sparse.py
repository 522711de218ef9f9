"""Index tiers over primary logs: dense (every id), and sparse (one entry a step of time or bytes)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

LOG = ["server", "process"]


def offsets(log: DataFrame) -> DataFrame:
    """Byte offset of every record in its server's and process's log, in time order."""
    w = Window.partitionBy(*LOG).orderBy("ts_us", "pid")
    return log.withColumn("offset", F.sum("len").over(w.rowsBetween(Window.unboundedPreceding, 0)) - F.col("len"))


def dense(log: DataFrame) -> DataFrame:
    """Every id with its place: as many entries as records."""
    return offsets(log).select("pid", *LOG, "offset", "len")


def build(log: DataFrame, step_us: int, step_bytes: int) -> DataFrame:
    """Sparse entries ``server, process, ts_us, offset``: the first record of each step of time or of bytes.

    In an ordered log the last entry at or before a record lies in the same time step
    and less than ``step_bytes`` (and one record) before it.
    """
    w = Window.partitionBy(*LOG).orderBy("ts_us", "pid")
    t, b = F.floor(F.col("ts_us") / step_us), F.floor(F.col("offset") / step_bytes)
    rows = offsets(log).withColumn("_t", t).withColumn("_b", b)
    new = F.lag("_t").over(w).isNull() | (F.col("_t") != F.lag("_t").over(w)) | (F.col("_b") != F.lag("_b").over(w))
    return rows.withColumn("_new", new).where("_new").select(*LOG, "ts_us", "offset")


def locate(index: DataFrame, refs: DataFrame, step_us: int, slack_us: int = 0) -> DataFrame:
    """For references ``server, process, ts_us`` (and what else they carry): ``start``, where to read from.

    Entries and references meet in buckets of time: each reference looks into its own
    bucket and, for slack, into those before. ``slack_us`` is how far records of the
    log may lie behind earlier ones.
    """
    back = -(-slack_us // step_us) + 1
    entries = index.select(*LOG, F.col("ts_us").alias("_e_ts"), F.col("offset").alias("_e_off"), F.floor(F.col("ts_us") / step_us).cast("long").alias("_b"))
    asked = refs.withColumn("_row", F.monotonically_increasing_id()) if "fid" not in refs.columns else refs.withColumn("_row", F.col("fid"))
    bucket = F.floor(F.col("ts_us") / step_us).cast("long")
    asked = asked.withColumn("_b", F.explode(F.sequence(bucket - back, bucket)))
    before = F.col("_e_ts") <= F.col("ts_us") if not slack_us else F.col("_e_ts") < F.col("ts_us") - slack_us
    found = asked.join(entries, [*LOG, "_b"]).where(before).groupBy("_row").agg(F.max("_e_off").alias("start"))
    base = refs.withColumn("_row", F.col("fid")) if "fid" in refs.columns else asked.drop("_b").dropDuplicates(["_row"])
    return base.join(found, "_row", "left").withColumn("start", F.coalesce("start", F.lit(0).cast("long"))).drop("_row")


def fetch(log: DataFrame, located: DataFrame) -> DataFrame:
    """Read forward from ``start`` to the record: ``bytes_read``, or null if it is not there."""
    at = offsets(log).select(*LOG, F.col("ts_us"), F.col("pid").alias("found_pid"), "offset", "len")
    found = located.join(at, [*LOG, "ts_us"], "left")
    return found.withColumn("bytes_read", F.col("offset") + F.col("len") - F.col("start"))


def tradeoff(log: DataFrame, refs: DataFrame, grid: list[tuple[int, int]]) -> DataFrame:
    """Index entries and bytes read a lookup for each pair of time and byte steps (a small grid).

    One ordered pass over the log marks, for every grid point, which records are entries and
    carries the last one's offset on, so each record knows where its lookup would begin;
    ``refs`` (``ref``) then joins that pass once. Nothing is read again for a grid point.
    """
    w = Window.partitionBy(*LOG).orderBy("ts_us", "pid")
    rows = offsets(log)
    new = lambda step, column: F.coalesce(F.floor(F.col(column) / step) != F.lag(F.floor(F.col(column) / step)).over(w), F.lit(True))
    for k, (step_us, step_bytes) in enumerate(grid):
        rows = rows.withColumn(f"_e{k}", new(step_us, "ts_us") | new(step_bytes, "offset"))
    so_far = w.rowsBetween(Window.unboundedPreceding, 0)
    for k in range(len(grid)):
        rows = rows.withColumn(f"_s{k}", F.last(F.when(F.col(f"_e{k}"), F.col("offset")), ignorenulls=True).over(so_far))
    each = lambda f: F.explode(F.array(*[F.struct(F.lit(k).alias("k"), f(k)) for k in range(len(grid))])).alias("x")
    rows = rows.select(F.col("pid").alias("ref"), "offset", "len", *[f"_e{k}" for k in range(len(grid))], *[f"_s{k}" for k in range(len(grid))])
    entries = rows.select(each(lambda k: F.col(f"_e{k}").cast("long").alias("e"))).groupBy("x.k").agg(F.sum("x.e").alias("entries"))
    read = refs.select("ref").join(rows, "ref").select(each(lambda k: (F.col("offset") + F.col("len") - F.col(f"_s{k}")).alias("bytes")))
    read = read.groupBy("x.k").agg(F.count("*").alias("lookups"), F.sum("x.bytes").alias("bytes_read"), F.max("x.bytes").alias("most_read"))
    steps = F.array(*[F.struct(F.lit(a).cast("long").alias("step_us"), F.lit(b).cast("long").alias("step_bytes")) for a, b in grid])
    return entries.join(read, "k").withColumn("_g", F.get(steps, F.col("k"))).select("_g.step_us", "_g.step_bytes", "entries", "lookups", "bytes_read", "most_read")


def build_unsorted(log: DataFrame, written: str, step_us: int) -> DataFrame:
    """Entries of a log whose records are only nearly in time order: ``server, process, high_us, offset``.

    Records lie in the order of ``written``. An entry is the first record of every step of the greatest time
    so far; all records before it are no later than its ``high_us``.
    """
    w = Window.partitionBy(*LOG).orderBy(written, "pid")
    so_far = w.rowsBetween(Window.unboundedPreceding, 0)
    rows = log.withColumn("offset", F.sum("len").over(so_far) - F.col("len")).withColumn("high_us", F.max("ts_us").over(so_far))
    step = F.floor(F.col("high_us") / step_us)
    return rows.withColumn("_new", F.coalesce(step != F.lag(step).over(w), F.lit(True))).where("_new").select(*LOG, "high_us", "offset")


def locate_unsorted(index: DataFrame, refs: DataFrame, slack_us: int) -> DataFrame:
    """``start`` for references ``fid, server, process, ts_us``: no record lies more than ``slack_us`` behind an
    earlier one, so what begins at the last entry whose high mark is below ``ts_us - slack_us`` holds the record.

    Entries and references are one ordered stream that carries the last entry on; no range join.
    """
    marks = index.select(*LOG, F.col("high_us").alias("_at"), F.lit(1).alias("_kind"), "offset", F.lit(None).cast("long").alias("fid"))
    asked = refs.select(*LOG, (F.col("ts_us") - slack_us).alias("_at"), F.lit(0).alias("_kind"), F.lit(None).cast("long").alias("offset"), F.col("fid").cast("long").alias("fid"))
    w = Window.partitionBy(*LOG).orderBy("_at", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    carried = marks.unionByName(asked).withColumn("start", F.coalesce(F.max("offset").over(w), F.lit(0).cast("long")))
    return refs.join(carried.where("_kind = 0").select("fid", "start"), "fid")
