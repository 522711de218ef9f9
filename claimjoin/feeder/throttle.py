"""Limits on work in flight."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pace(requests: DataFrame, key: list[str], arrival: str, order: list[str], service_us: int) -> DataFrame:
    """Release times when one request may start every ``service_us``: a running maximum."""
    w = Window.partitionBy(*key).orderBy(*order)
    rows = requests.withColumn("_i", (F.row_number().over(w) - 1).cast("long"))
    top = F.max(F.col(arrival) - F.col("_i") * service_us).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("release_us", top + F.col("_i") * service_us).drop("_i")


def in_flight(requests: DataFrame, key: list[str], start: str, end: str) -> DataFrame:
    """Work in flight after each change (ends before starts at one instant)."""
    one = requests.select(*key, F.col(start).alias("at_us"), F.lit(1).alias("d"))
    two = requests.select(*key, F.col(end).alias("at_us"), F.lit(-1).alias("d"))
    change = one.unionByName(two).groupBy(*key, "at_us").agg(F.sum("d").alias("d"))
    w = Window.partitionBy(*key).orderBy("at_us").rowsBetween(Window.unboundedPreceding, 0)
    return change.select(*key, "at_us", F.sum("d").over(w).alias("n"))


def admitted(arrivals: list[int], limit: int, service_us: int) -> list[bool]:
    """Exact admission: refuse while ``limit`` requests are in flight."""
    busy: list[int] = []
    out = []
    for a in arrivals:
        while busy and busy[0] <= a:
            heapq.heappop(busy)
        out.append(len(busy) < limit)
        if out[-1]:
            heapq.heappush(busy, a + service_us)
    return out


def admit(requests: DataFrame, limit: int, service_us: int) -> DataFrame:
    """``worker, fid, arrival_us, ok``: a refused request goes back to the feeder.

    Whether a request is refused depends on those in flight before it, so a trace is
    sequential; but after a gap of one service time nothing is in flight, and each
    stretch between such gaps is a group of its own.
    """

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["arrival_us", "fid"])
        return frame.assign(ok=admitted(frame["arrival_us"].tolist(), limit, service_us))[["worker", "fid", "arrival_us", "ok"]]

    w = Window.partitionBy("worker").orderBy("arrival_us", "fid")
    gap = F.coalesce(F.col("arrival_us") - F.lag("arrival_us").over(w), F.lit(0)) >= service_us
    rows = requests.select("worker", "fid", "arrival_us").withColumn("_new", gap.cast("long"))
    rows = rows.withColumn("piece", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")
    return rows.groupBy("worker", "piece").applyInPandas(run, "worker long, fid long, arrival_us long, ok boolean")


def cap_outstanding(requests: DataFrame, limit: int, rtt_us: int) -> DataFrame:
    """Claims paced so that at most ``limit`` of a worker are outstanding: one starts every ``rtt / limit``."""
    return pace(requests, ["worker"], "arrival_us", ["arrival_us", "fid"], -(-rtt_us // limit))
