"""Joins of more than two streams, and a fast path with a sweep behind it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..ledger import claims


def join_all(foreign: DataFrame, primaries: list[tuple[str, DataFrame, str, str]]) -> DataFrame:
    """``primaries``: name, frame, reference column (of the foreign event or, as
    ``name.column``, of an earlier primary: a chain) and key column.

    Every primary stays nested under its name; ``complete`` is true if all are there,
    and only then may the event be claimed.
    """
    rows, names = foreign, []
    for name, frame, ref, key in primaries:
        side = frame.select(F.col(key).alias("_k"), F.struct(*frame.columns).alias(name))
        rows = rows.join(side, F.col(ref) == F.col("_k"), "left").drop("_k")
        names.append(name)
    complete = F.lit(True)
    for name in names:
        complete = complete & F.col(name).isNotNull()
    return rows.withColumn("complete", complete)


def claim_complete(rows: DataFrame, token: Column, f_ts: str, ledger: DataFrame | None = None) -> DataFrame:
    """Verdicts of events joined to several primaries: WAITING until all are there, and only then a claim."""
    asked = rows.withColumn("token", token).withColumn("event_ts_us", F.col(f_ts)).withColumn("request_ts_us", F.col(f_ts))
    state = F.when(~F.col("complete"), "WAITING").when(F.col("fid").isNull(), claims.BAD_ID)
    if ledger is not None:
        asked = asked.join(ledger.select("fid", F.col("token").alias("_held"), F.lit(True).alias("_there")), "fid", "left")
        state = F.coalesce(state, claims.held_state())
    return claims.decide(asked.withColumn("_state", state).drop("_held", "_there"))


def fast_then_sweep(fast: DataFrame, log: DataFrame, ledger: DataFrame | None = None) -> DataFrame:
    """Events of the fast path, and from the log those it missed; each id once, the fast copy
    first, with its ``path``. What the ledger has is left out; other columns are kept."""
    both = fast.withColumn("path", F.lit("fast")).unionByName(log.withColumn("path", F.lit("sweep")), allowMissingColumns=True)
    if ledger is not None:
        both = both.join(ledger.select("fid"), "fid", "left_anti")
    rest = [c for c in both.columns if c != "fid"]
    return both.groupBy("fid").agg(F.min_by(F.struct(*rest), "path").alias("x")).select("fid", "x.*")
