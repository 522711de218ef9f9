"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, left_at: str, right_at: str, value: str, tie: str, out: str) -> DataFrame:
    """Each left row with the right side's ``value`` of the latest time not after its own, by key.

    Both sides in one ordered pass by key: no theta join, one exchange.
    """
    names = [c for c in left.columns if c not in (key, left_at)]
    l_rows = left.select(key, F.col(left_at).alias("_at"), F.lit(1).alias("_side"), F.lit(None).cast("long").alias("_tie"), F.struct(*names).alias("_row"), F.lit(None).cast(right.schema[value].dataType).alias("_value"))
    r_rows = right.select(key, F.col(right_at).alias("_at"), F.lit(0).alias("_side"), F.col(tie).cast("long").alias("_tie"), F.lit(None).cast(l_rows.schema["_row"].dataType).alias("_row"), F.col(value).alias("_value"))
    w = Window.partitionBy(key).orderBy("_at", "_side", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    both = l_rows.unionByName(r_rows).withColumn(out, F.last("_value", ignorenulls=True).over(w))
    return both.where("_side = 1").select(key, F.col("_at").alias(left_at), "_row.*", out)


def ranged(points: DataFrame, at: str, ranges: DataFrame, start: str, end: str, width: int) -> DataFrame:
    """Points inside half-open ranges: both meet in buckets of ``width``, then the exact test."""
    low = F.floor(F.col(start) / width)
    high = F.floor((F.col(end) - 1) / width)
    r = ranges.withColumn("_b", F.explode(F.sequence(low, high)))
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    return p.join(r, "_b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_b")


def salted(facts: DataFrame, dims: DataFrame, key: str, salts: int, spread: str) -> DataFrame:
    """An inner join for a key that holds a great share of the facts: its rows go to ``salts`` tasks."""
    f = facts.withColumn("_s", F.pmod(F.xxhash64(spread), F.lit(salts)).cast("int"))
    d = dims.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return f.join(d, [key, "_s"]).drop("_s")


def top_per_group(df: DataFrame, group: list[str], order: list, k: int) -> DataFrame:
    w = Window.partitionBy(*group).orderBy(*order)
    return df.withColumn("_rank", F.row_number().over(w)).where(F.col("_rank") <= k).drop("_rank")
