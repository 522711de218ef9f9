"""The recent tier: simulated caches filled by a sequential reader of the primary log."""

from __future__ import annotations

from collections import OrderedDict

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def fifo(primary: DataFrame, lookups: DataFrame, node: Column, capacity: int | list[int]) -> DataFrame:
    """Hits with the last ``capacity`` inserts of each node kept, without simulation.

    An entry is there iff it was inserted and fewer than ``capacity`` inserts followed
    it. Inserts and lookups are one ordered stream with a running count; no range join.
    ``primary``: ``pid, p_arrival_us``; ``lookups``: ``fid, ref, at_us``. Columns ``hit``
    (one capacity) or ``hit_<C>``.
    """
    inserts = primary.select(node.alias("node"), F.col("p_arrival_us").alias("at_us"), F.lit(0).alias("kind"), F.col("pid").alias("tie"), F.lit(None).cast("long").alias("fid"), F.col("pid").alias("ref"))
    gets = lookups.withColumn("pid", F.col("ref")).select(node.alias("node"), "at_us", F.lit(1).alias("kind"), F.col("fid").alias("tie"), "fid", "ref")
    w = Window.partitionBy("node").orderBy("at_us", "kind", "tie").rowsBetween(Window.unboundedPreceding, 0)
    counted = inserts.unionByName(gets).withColumn("seen", F.sum((F.col("kind") == 0).cast("long")).over(w))
    rank = counted.where("kind = 0").select("ref", F.col("seen").alias("rank"), F.col("at_us").alias("in_us"))
    found = counted.where("kind = 1").select("fid", "ref", "at_us", "seen").join(rank, "ref", "left")
    inside = lambda c: F.coalesce((F.col("in_us") <= F.col("at_us")) & (F.col("seen") - F.col("rank") < c), F.lit(False))
    if isinstance(capacity, int):
        return found.withColumn("hit", inside(capacity)).drop("seen", "rank", "in_us")
    for c in capacity:
        found = found.withColumn(f"hit_{c}", inside(c))
    return found.drop("seen", "rank", "in_us")


def window(rows: DataFrame, at: str, filled: str, horizon_us: int) -> Column:
    """Hit iff the primary arrived, and within the horizon before the lookup."""
    age = F.col(at) - F.col(filled)
    return (age >= 0) & (age <= horizon_us)


def lru_trace(events: list[tuple[int, int, int]], capacity: int) -> list[bool]:
    """Hits of an ordered trace ``(time, kind, key)``: kind 0 inserts, kind 1 looks up and touches."""
    held: OrderedDict[int, None] = OrderedDict()
    hits = []
    for _, kind, key in events:
        if kind == 0:
            held[key] = None
            held.move_to_end(key)
            if len(held) > capacity:
                held.popitem(last=False)
        else:
            hits.append(key in held)
            if hits[-1]:
                held.move_to_end(key)
    return hits


def lru(primary: DataFrame, lookups: DataFrame, node: Column, capacity: int) -> DataFrame:
    """Exact least-recently-used hits by node: ``node, fid, ref, hit``.

    Recency depends on all earlier hits, so each node's trace is sequential; nodes are
    shards of a consistent-hash ring, and one holds only its own share of the keys.
    """
    inserts = primary.select(node.alias("node"), F.col("p_arrival_us").alias("at_us"), F.lit(0).alias("kind"), F.col("pid").alias("tie"), F.lit(-1).cast("long").alias("fid"), F.col("pid").alias("ref"))
    gets = lookups.withColumn("pid", F.col("ref")).select(node.alias("node"), "at_us", F.lit(1).alias("kind"), F.col("fid").alias("tie"), "fid", "ref")

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["at_us", "kind", "tie"], kind="stable")
        hits = lru_trace(list(zip(frame["at_us"], frame["kind"], frame["ref"], strict=True)), capacity)
        got = frame[frame["kind"] == 1]
        return pd.DataFrame({"node": got["node"].astype(str), "fid": got["fid"], "ref": got["ref"], "hit": hits})

    return inserts.unionByName(gets).groupBy("node").applyInPandas(run, "node string, fid long, ref long, hit boolean")
