"""The index that a lake gives for free: ids carry time, so partitions prune."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_primary(primary: DataFrame, path: str) -> None:
    """Primary events by date and hour, sorted by id within files."""
    at = F.timestamp_micros("p_ts_us")
    rows = primary.withColumn("p_date", F.date_format(at, "yyyy-MM-dd")).withColumn("p_hour", F.hour(at))
    rows.repartition("p_date", "p_hour").sortWithinPartitions("p_date", "p_hour", "pid").write.partitionBy("p_date", "p_hour").parquet(path)


def pruned_lookup(refs: DataFrame, primary: DataFrame) -> DataFrame:
    """``refs`` (``ref, ref_ts_us``) joined to a partitioned primary table.

    The hours that the references name prune the scan at run time.
    """
    at = F.timestamp_micros("ref_ts_us")
    keyed = refs.withColumn("p_date", F.date_format(at, "yyyy-MM-dd")).withColumn("p_hour", F.hour(at))
    return keyed.join(primary, (keyed["p_date"] == primary["p_date"]) & (keyed["p_hour"] == primary["p_hour"]) & (F.col("ref") == F.col("pid"))).drop(keyed["p_date"], keyed["p_hour"])
