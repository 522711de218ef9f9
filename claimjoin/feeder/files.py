"""Growing log files: layout, discovery, per-file offsets, disjoint pieces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def layout(log: DataFrame, keys: list[str], order: list[str], length: str, max_bytes: int) -> DataFrame:
    """File number and offset of every record when a log rolls over after ``max_bytes``."""
    w = Window.partitionBy(*keys).orderBy(*order)
    rows = log.withColumn("_at", F.sum(length).over(w.rowsBetween(Window.unboundedPreceding, 0)) - F.col(length))
    rows = rows.withColumn("file_no", F.floor(F.col("_at") / max_bytes).cast("long"))
    return rows.withColumn("offset", F.col("_at") - F.min("_at").over(Window.partitionBy(*keys, "file_no"))).drop("_at")


def scan(spark: SparkSession, path: str, state: DataFrame | None = None) -> DataFrame:
    """Files that are new or have grown: ``path, next_offset, size``."""
    found = spark.read.format("binaryFile").load(path).select("path", F.col("length").alias("size"))
    if state is None:
        return found.select("path", F.lit(0).cast("long").alias("next_offset"), "size")
    joined = found.join(state.select("path", "next_offset"), "path", "left").select("path", F.coalesce("next_offset", F.lit(0)).cast("long").alias("next_offset"), "size")
    return joined.where("size > next_offset")


def advance(state: DataFrame | None, consumed: DataFrame) -> DataFrame:
    """Next offsets after reading: the greatest of old and new, so repeats do no harm."""
    rows = consumed.select("path", F.col("size").alias("next_offset"))
    if state is not None:
        rows = rows.unionByName(state.select("path", "next_offset"))
    return rows.groupBy("path").agg(F.max("next_offset").alias("next_offset"))


def split(work: DataFrame, piece_bytes: int) -> DataFrame:
    """Disjoint pieces ``path, start, end`` that cover the work."""
    starts = F.sequence(F.col("next_offset"), F.col("size") - 1, F.lit(piece_bytes).cast("long"))
    return work.select("path", "size", F.explode(starts).alias("start")).select("path", "start", F.least(F.col("start") + piece_bytes, F.col("size")).alias("end"))
