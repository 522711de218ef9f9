"""Cost and accuracy measures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _n(condition: Column) -> Column:
    return F.coalesce(F.sum(condition.cast("long")), F.lit(0))


def latency(rows: DataFrame, event_us: str, ready_us: str, by: Column | None = None, approximate: bool = False) -> DataFrame:
    """Mean and percentiles of seconds from the event to its output, by a group (a day) or in all.

    ``approximate`` keeps one sketch a group instead of all distinct values.
    """
    seconds = (F.col(ready_us) - F.col(event_us)) / 1e6
    pick = (lambda p: F.percentile_approx("_s", p, 10000)) if approximate else (lambda p: F.percentile("_s", p))
    values = rows.withColumn("_s", seconds).withColumn("_us", F.col(ready_us) - F.col(event_us))
    grouped = values.groupBy(by.alias("step")) if by is not None else values.groupBy()
    return grouped.agg(F.count("*").alias("n"), F.floor(F.sum("_us") / F.count("*")).cast("long").alias("mean_us"), *[F.round(pick(p), 6).alias(f"p{round(p * 100)}_s") for p in (0.5, 0.9, 0.99)])


def completeness(rows: DataFrame, event_us: str, ready_us: str, seconds: list[int]) -> DataFrame:
    """Events joined within each number of seconds, of all joinable ones."""
    s = (F.col(ready_us) - F.col(event_us)) / 1e6
    wide = rows.agg(F.count("*").alias("joinable"), *[_n(s <= t).alias(f"w{t}") for t in seconds])
    return wide.select("joinable", F.explode(F.array(*[F.struct(F.lit(t).cast("long").alias("within_s"), F.col(f"w{t}").alias("joined")) for t in seconds])).alias("x")).select("joinable", "x.within_s", "x.joined")


def redundancy(races: DataFrame) -> DataFrame:
    """Joined events, redundant joins, and join attempts in all."""
    return races.agg(F.count("*").alias("joined"), F.coalesce(F.sum(F.col("n_redundant").cast("long")), F.lit(0)).alias("redundant"), (F.count("*") + F.coalesce(F.sum(F.col("n_redundant").cast("long")), F.lit(0))).alias("attempts"))


def volume(frame: DataFrame, length: Column, name: str) -> DataFrame:
    return frame.agg(F.count("*").alias("rows"), F.coalesce(F.sum(length.cast("long")), F.lit(0)).alias("bytes")).select(F.lit(name).alias("stream"), "rows", "bytes")


def balance(counts: DataFrame, n: str = "n") -> DataFrame:
    """Parts, rows, greatest part, and greatest over mean."""
    return counts.agg(F.count("*").alias("parts"), F.sum(n).alias("rows"), F.max(n).alias("largest"), F.round(F.max(n) * F.count("*") / F.sum(n), 4).alias("to_mean"))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Pairs right, wrong and missed against the truth (frames of equal columns)."""
    cols = truth.columns
    one = lambda df, name: df.select(*cols).groupBy(*cols).agg(F.count("*").alias(name))
    both = one(found, "a").join(one(truth, "b"), cols, "full_outer").fillna(0, ["a", "b"])
    s = lambda c: F.coalesce(F.sum(c), F.lit(0))
    return both.agg(s(F.least("a", "b")).alias("right"), s(F.greatest(F.lit(0), F.col("a") - F.col("b"))).alias("wrong"), s(F.greatest(F.lit(0), F.col("b") - F.col("a"))).alias("missed"))


def throughput(rows: DataFrame, ready_us: str, step_us: int) -> DataFrame:
    """Joined events in each step of time."""
    return rows.groupBy(F.floor(F.col(ready_us) / step_us).cast("long").alias("step")).agg(F.count("*").alias("n"))


def io_saved(lookups: DataFrame, hits: DataFrame, primary: DataFrame, seek_equals_bytes: int) -> DataFrame:
    """Random reads that the cache saves against the bytes that filling it reads."""
    h = hits.agg(F.count("*").alias("lookups"), _n(F.col("hit")).alias("seeks_saved"))
    fill = primary.agg(F.coalesce(F.sum((F.length("props") + 40).cast("long")), F.lit(0)).alias("fill_bytes"))
    return h.crossJoin(F.broadcast(fill)).withColumn("bytes_worth", F.col("seeks_saved") * seek_equals_bytes)


def availability(times: DataFrame, at: str, outages: list[tuple[str, int, int]], sites: list[str]) -> DataFrame:
    """Instants in which each site alone would serve (``only_<site>``), and in which any of the sites does.

    ``outages``: site, start, end; a handful by nature, so they fold into conditions.
    """
    up = {s: ~reduce(lambda x, o: x | ((F.col(at) >= o[1]) & (F.col(at) < o[2])), [o for o in outages if o[0] == s], F.lit(False)) for s in sites}
    n = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
    return times.agg(F.count("*").alias("hours"), *[n(up[s]).alias(f"only_{s.lower()}") for s in sites], n(reduce(lambda x, y: x | y, up.values())).alias("two_sites"))
