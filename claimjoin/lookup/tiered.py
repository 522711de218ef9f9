"""Tiers: recent cache, then the index over logs, then not found."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def get(lookups: DataFrame, known: DataFrame, cached: DataFrame | None) -> DataFrame:
    """``fid`` with ``tier``: CACHE, INDEX or NONE. ``cached``: ``fid, hit``; None disables the cache.

    Only what the cache does not have goes to the second tier.
    """
    if cached is None:
        rows = lookups.withColumn("hit", F.lit(False))
    else:
        rows = lookups.join(cached.select("fid", "hit"), "fid", "left").withColumn("hit", F.coalesce("hit", F.lit(False)))
    first = rows.where("hit").withColumn("tier", F.lit("CACHE"))
    rest = rows.where("not hit").join(known.select(F.col("pid").alias("ref"), F.lit(True).alias("_k")), "ref", "left")
    second = rest.withColumn("tier", F.when(F.col("_k"), "INDEX").otherwise("NONE")).drop("_k")
    return first.unionByName(second.select(first.columns)).drop("hit")


def traffic(tiers: DataFrame, at_us: str, step_us: int) -> DataFrame:
    """Lookups and second-tier lookups in each step of time."""
    return tiers.groupBy(F.floor(F.col(at_us) / step_us).cast("long").alias("step")).agg(F.count("*").alias("lookups"), F.sum((F.col("tier") != "CACHE").cast("long")).alias("second"))
