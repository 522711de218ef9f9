"""What the engine is compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def snapshot_join(pairs: DataFrame, f_arrival: str, p_arrival: str, as_of_us: int) -> DataFrame:
    """A one-shot join over what has arrived: no retry."""
    return pairs.where((F.col(f_arrival) <= as_of_us) & (F.col(p_arrival) <= as_of_us))


def window_join(pairs: DataFrame, a: str, b: str, widths_us: list[int]) -> DataFrame:
    """Windowed stream joins: pairs kept at each width, of all."""
    lag = F.abs(F.col(a) - F.col(b))
    wide = pairs.agg(F.count("*").alias("pairs"), *[F.coalesce(F.sum((lag <= w).cast("long")), F.lit(0)).alias(f"w{i}") for i, w in enumerate(widths_us)])
    return wide.select("pairs", F.explode(F.array(*[F.struct(F.lit(w).cast("long").alias("width_us"), F.col(f"w{i}").alias("kept")) for i, w in enumerate(widths_us)])).alias("x")).select("pairs", "x.width_us", "x.kept")


def embed_payload(pairs: DataFrame, payload: Column, limit: int) -> DataFrame:
    """The primary's data inside the foreign event: events that fit the limit, and bytes added."""
    size = F.octet_length(payload)
    return pairs.agg(F.count("*").alias("events"), F.coalesce(F.sum((size <= limit).cast("long")), F.lit(0)).alias("fit"), F.coalesce(F.sum(size.cast("long")), F.lit(0)).alias("bytes"))


def uncoordinated(races: DataFrame, sites: list[str]) -> DataFrame:
    """Every site writes whatever it joins (``try_<site>`` tells when): rows, distinct ids, duplicates."""
    rows = races.select("fid", F.explode(F.filter(F.array(*[F.struct(F.lit(s).alias("site"), F.col(f"try_{s}").alias("at")) for s in sites]), lambda x: x["at"].isNotNull())).alias("x"))
    by = rows.groupBy("fid").agg(F.count("*").alias("n"))
    return by.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("rows_out"), F.count("*").alias("distinct_out"), F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("duplicates"))


def batch_atomic(rows: DataFrame, batch: Column, ready_us: str) -> DataFrame:
    """All-or-nothing batches: a batch is ready when its last member is; one orphan blocks it."""
    return rows.groupBy(batch.alias("batch")).agg(F.count("*").alias("n"), (F.count("*") == F.count(ready_us)).alias("complete"), F.when(F.count("*") == F.count(ready_us), F.max(ready_us)).alias("ready_us"))


def staged_latency(rows: DataFrame, event_us: str, ready_us: str, stages: int, flush_us: int) -> DataFrame:
    """Stages that hand over on disk: each waits for the next flush."""
    at = F.col(ready_us)
    for _ in range(stages):
        at = (F.floor(at / flush_us) + 1) * flush_us
    return rows.withColumn("staged_us", at.cast("long"))


def file_affinity(rows: DataFrame, owner: Column, workers: int) -> DataFrame:
    """Work tied to the worker that owns the primary's file: load of each worker."""
    return rows.groupBy((owner % workers).alias("worker")).agg(F.count("*").alias("n"))
