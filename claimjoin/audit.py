"""Audit and repair: from nearly exact within seconds to exact eventually."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .ledger import claims


def missing(inputs: DataFrame, output: DataFrame) -> DataFrame:
    """Input events that are not in the output."""
    return inputs.join(output.select("fid"), "fid", "left_anti")


def classify(inputs: DataFrame, output: DataFrame, ledger: DataFrame, primary: DataFrame, floor_us: int | None = None, skipped: DataFrame | None = None) -> DataFrame:
    """Every input event with its ``state``: OK, TOO_OLD, SKIPPED, CLAIMED_NOT_WRITTEN, ORPHAN or NEVER_CLAIMED."""
    flag = lambda df, key, name: df.select(F.col(key).alias("_k"), F.lit(True).alias(name)).distinct()
    rows = inputs
    for df, key, on, name in ((output, "fid", "fid", "_out"), (ledger, "fid", "fid", "_led"), (primary, "pid", "ref", "_pri"), *([(skipped, "fid", "fid", "_skp")] if skipped is not None else [])):
        rows = rows.join(flag(df, key, name), F.col(on) == F.col("_k"), "left").drop("_k")
    state = F.when(F.col("_out"), "OK")
    if floor_us is not None:
        state = state.when(F.col("event_ts_us") < floor_us, "TOO_OLD")
    if skipped is not None:
        state = state.when(F.col("_skp"), "SKIPPED")
    state = state.when(F.col("_led"), "CLAIMED_NOT_WRITTEN").when(F.col("_pri").isNull(), "ORPHAN").otherwise("NEVER_CLAIMED")
    return rows.withColumn("state", state).drop("_out", "_led", "_pri", "_skp")


def repairable(lost: DataFrame, ledger: DataFrame, lives: DataFrame) -> DataFrame:
    """Lost events whose claiming worker has since ended: ``lives`` has ``worker, process, start_us, end_us``
    (null: still alive). A worker that lives may yet write, so its claims are left alone."""
    held = lost.select("fid").join(ledger.select("fid", "token"), "fid").where("token is not null")
    on = (F.col("token.worker") == F.col("worker")) & (F.col("token.process") == F.col("process")) & (F.col("token.ts_us") >= F.col("start_us")) & (F.col("token.ts_us") < F.coalesce(F.col("end_us"), F.lit((1 << 62))))
    return held.join(lives, on).where("end_us is not null").select("fid", "token")


def repair(ledger: DataFrame, lost: DataFrame, requests: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The ledger without the lost claims, and verdicts of claiming them again."""
    freed = claims.release(ledger, lost)
    again = requests.join(lost.select("fid"), "fid", "left_semi")
    return freed, claims.claim(again, freed)


def guarantees(output: DataFrame, joinable: DataFrame) -> DataFrame:
    """Rows, duplicates and events missing of the joinable ones: all that the engine promises."""
    out = output.agg(F.count("*").alias("rows_out"), F.countDistinct("fid").alias("distinct_out"))
    gone = missing(joinable, output).agg(F.count("*").alias("missing"))
    return out.crossJoin(F.broadcast(gone)).select("rows_out", (F.col("rows_out") - F.col("distinct_out")).alias("duplicates"), "missing")
