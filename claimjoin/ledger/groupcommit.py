"""Group commit: many queued claims in one transaction of a shard."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BATCH = "shard long, piece long, seq int, start_us long, done_us long, n_requests int, wait_us long"


def by_slot(requests: DataFrame, commit_us: int) -> DataFrame:
    """Cadence form: everything that arrives within one commit slot is one transaction."""
    slot = F.floor(F.col("arrival_us") / commit_us).cast("long")
    return requests.groupBy("shard", slot.alias("slot")).agg(F.count("*").alias("n_requests"), F.min("arrival_us").alias("first_us"))


def simulate(arrivals: list[int], commit_us: int, cap: int | None = None) -> list[tuple[int, int, int, int]]:
    """Exact batches ``start, done, requests, total wait``: what queued while one commit ran is the next;
    an empty queue lets the next request start at once."""
    out, i, free = [], 0, 0
    while i < len(arrivals):
        start = max(free, arrivals[i])
        j = i
        while j < len(arrivals) and arrivals[j] <= start and (cap is None or j - i < cap):
            j += 1
        free = start + commit_us
        out.append((start, free, j - i, sum(free - a for a in arrivals[i:j])))
        i = j
    return out


def exact(requests: DataFrame, commit_us: int, cap: int | None = None) -> DataFrame:
    """Exact form for ``shard, arrival_us``.

    A shard's trace falls into pieces that share no queue. Without a cap a gap of two
    commit times starts one. With a cap, a request is surely done two commit times
    after a server that takes ``cap`` requests a commit one by one would be done with
    it (all later batches are full, or the queue was empty meanwhile), and that time is
    a running maximum; a request that comes later starts a new piece.
    """
    w = Window.partitionBy("shard").orderBy("arrival_us")
    rows = requests.select(F.col("shard").cast("long").alias("shard"), "arrival_us")
    if cap is None:
        idle = F.coalesce(F.col("arrival_us") - F.lag("arrival_us").over(w), F.lit(0)) >= 2 * commit_us
    else:
        # in units of a cap-th of a microsecond, so that all stays whole numbers
        i = F.row_number().over(w).cast("long")
        rows = rows.withColumn("_i", i).withColumn("_busy", F.max(F.col("arrival_us") * cap - (F.col("_i") - 1) * commit_us).over(w.rowsBetween(Window.unboundedPreceding, 0)) + F.col("_i") * commit_us + 2 * cap * commit_us)
        idle = F.coalesce(F.col("arrival_us") * cap >= F.lag("_busy").over(w), F.lit(False))
    rows = rows.withColumn("_new", idle.cast("long")).withColumn("piece", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0))).select("shard", "arrival_us", "piece")

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        done = simulate(np.sort(frame["arrival_us"].to_numpy()).tolist(), commit_us, cap)
        return pd.DataFrame([(key[0], key[1], n, s, e, k, t) for n, (s, e, k, t) in enumerate(done)], columns=[c.split()[0] for c in BATCH.split(", ")])

    return rows.groupBy("shard", "piece").applyInPandas(run, BATCH)


def unbatched(requests: DataFrame, commit_us: int) -> DataFrame:
    """One commit for each request in a queue: done time in closed form (a running maximum)."""
    w = Window.partitionBy("shard").orderBy("arrival_us", "fid")
    rows = requests.withColumn("_i", (F.row_number().over(w) - 1).cast("long"))
    top = F.max(F.col("arrival_us") - F.col("_i") * commit_us).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("done_us", top + (F.col("_i") + 1) * commit_us).drop("_i")


def client_batched(requests: DataFrame, clients: int, slot_us: int) -> DataFrame:
    """Batches made by each client alone: ``clients`` times the transactions of the shard's own."""
    return requests.groupBy("shard", (F.col("fid") % clients).alias("client"), F.floor(F.col("arrival_us") / slot_us).cast("long").alias("slot")).agg(F.count("*").alias("n_requests"))


def effect(slots: DataFrame, commit_us: int) -> DataFrame:
    """Requests and transactions of each shard, mean and greatest batch, per-second rates."""
    by = slots.groupBy("shard").agg(F.sum("n_requests").alias("requests"), F.count("*").alias("transactions"), F.max("n_requests").alias("largest"), F.min("slot").alias("_a"), F.max("slot").alias("_b"))
    seconds = (F.col("_b") - F.col("_a") + 1) * (commit_us / 1e6)
    return by.select("shard", "requests", "transactions", "largest", F.round(F.col("requests") / seconds, 4).alias("requests_per_s"), F.round(F.col("transactions") / seconds, 4).alias("transactions_per_s"), F.round(F.col("requests") / F.col("transactions"), 4).alias("mean_batch"))
