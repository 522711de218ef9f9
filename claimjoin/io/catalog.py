"""Tables of a directory, with times as microseconds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts: Column | str) -> Column:
    """Microseconds since 1970 of a zone-less timestamp, in any session zone."""
    ts = F.col(ts) if isinstance(ts, str) else ts
    return F.unix_micros(F.from_utc_timestamp(ts.cast("timestamp"), F.current_timezone()))


def from_micros(us: Column | str) -> Column:
    """A TIMESTAMP (which watermarks need) of microseconds."""
    return F.timestamp_micros(us)


def register(spark: SparkSession, sf_dir: str) -> None:
    """All tables as temporary views, for SQL users."""
    for name in TABLES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)
