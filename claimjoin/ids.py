"""Event identity: server, process and a locally monotone timestamp; clocks and order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

TS_DIGITS = 17


def make_event_id(server: Column | str, process: Column | str, ts_us: Column | str) -> Column:
    """``server:process:ts`` with padded numbers, so that text order is key order."""
    col = lambda c: F.col(c) if isinstance(c, str) else c
    return F.concat_ws(":", col(server).cast("string"), F.lpad(col(process).cast("string"), 5, "0"), F.lpad(col(ts_us).cast("string"), TS_DIGITS, "0"))


def parse_event_id(event_id: Column | str) -> Column:
    """Struct ``server, process, ts_us`` of an id; a malformed id gives nulls."""
    parts = F.split(event_id, ":")
    return F.struct(parts[0].alias("server"), F.try_element_at(parts, F.lit(2)).try_cast("int").alias("process"), F.try_element_at(parts, F.lit(3)).try_cast("bigint").alias("ts_us"))


def monotone_ts(df: DataFrame, keys: list[str], ts: str, order: list[str], out: str = "mono_ts") -> DataFrame:
    """Strictly increasing times for each process: the greater of the clock and the last time plus one.

    In closed form: the running maximum of ``ts - row`` plus ``row``.
    """
    w = Window.partitionBy(*keys).orderBy(*order)
    row = F.row_number().over(w)
    numbered = df.withColumn("_row", row.cast("bigint"))
    top = F.max(F.col(ts) - F.col("_row")).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return numbered.withColumn(out, top + F.col("_row")).drop("_row")


def duplicate_ids(df: DataFrame, key: str) -> DataFrame:
    """Ids that occur more than once (none, if generation is right)."""
    return df.groupBy(key).agg(F.count("*").alias("n")).where("n > 1")


def apply_skew(ts_us: Column | str, skew: Column, bound_us: int) -> Column:
    """A local clock: true time plus an offset bounded by the skew."""
    return (F.col(ts_us) if isinstance(ts_us, str) else ts_us) + F.greatest(F.lit(-bound_us), F.least(F.lit(bound_us), skew))


def skew_violations(df: DataFrame, true_us: str, local_us: str, bound_us: int) -> DataFrame:
    return df.where(F.abs(F.col(local_us) - F.col(true_us)) > bound_us)


def disorder(df: DataFrame, keys: list[str], ts: str, order: list[str]) -> DataFrame:
    """For each log: rows, rows behind an earlier one, and the greatest step back in time."""
    w = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    back = df.select(*keys, (F.max(ts).over(w) - F.col(ts)).alias("back"))
    return back.groupBy(*keys).agg(F.count("*").alias("n"), F.sum((F.col("back") > 0).cast("long")).alias("behind"), F.max("back").alias("max_back_us"))
