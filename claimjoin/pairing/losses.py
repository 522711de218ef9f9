"""Claims whose output was never written, with and without tokens."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..hashing import stable_hash
from ..ledger import claims


def faults(rows: DataFrame, ack_mod: int = 100, crash_mod: int = 10000) -> DataFrame:
    """Deterministic faults: the reply of a claim is lost, or the worker dies after the claim."""
    return rows.withColumn("ack_lost", stable_hash("ack", "fid") % ack_mod == 0).withColumn("crashed", stable_hash("crash", "fid") % crash_mod == 0)


def lost(tokens: bool) -> Column:
    """A lost reply is survived by repeating the same claim with its token; a crash is not."""
    return F.col("crashed") if tokens else F.col("crashed") | F.col("ack_lost")


def sends(rows: DataFrame, at_us: str, timeout_us: int) -> DataFrame:
    """Claims as the ledger sees them: one each, and the same again after a time-out where the reply was lost."""
    times = F.when(F.col("ack_lost"), F.array(F.col(at_us), F.col(at_us) + timeout_us)).otherwise(F.array(at_us))
    token = claims.token(stable_hash("p1", "fid") % 8, F.lit(0), F.col(at_us))
    return rows.withColumn("token", token).withColumn("event_ts_us", F.col(at_us)).withColumn("request_ts_us", F.explode(times))


def written(verdicts: DataFrame) -> DataFrame:
    """Ids whose row reaches the output: the worker lives, and the last reply it got says won."""
    last = verdicts.groupBy("fid").agg(F.max_by("verdict", "request_ts_us").alias("verdict"), F.max("crashed").alias("crashed"))
    return last.where(F.col("verdict").isin(claims.WON, claims.WON_RETRY) & ~F.col("crashed")).select("fid")


def simulate(rows: DataFrame, at_us: str = "arr_a_us", timeout_us: int = 500_000) -> DataFrame:
    """Events, and losses without and with tokens, by sending every claim through the ledger."""
    sent = sends(rows, at_us, timeout_us)
    out = rows.select("fid")
    for name, tokens in (("plain", False), ("token", True)):
        out = out.join(written(claims.claim(sent, tokens=tokens)).withColumn(f"_{name}", F.lit(1)), "fid", "left")
    gone = lambda c: F.coalesce(F.sum(F.col(c).isNull().cast("long")), F.lit(0))
    return out.agg(F.count("*").alias("claimed"), gone("_plain").alias("lost_plain"), gone("_token").alias("lost_token"))


def claim_retries(requests: DataFrame, at_us: str, timeout_us: int, tries: int) -> DataFrame:
    """The same claim, with the same token, repeated after a time-out: one row for each send."""
    times = F.sequence(F.col(at_us), F.col(at_us) + timeout_us * (tries - 1), F.lit(timeout_us).cast("long"))
    return requests.withColumn("request_ts_us", F.explode(times))


def on_crash(requests: DataFrame, start: str, end: str, crash_us: int) -> DataFrame:
    """Claims of each worker that were outstanding when it died: what may be lost."""
    return requests.where((F.col(start) <= crash_us) & (F.col(end) > crash_us)).groupBy("worker").agg(F.count("*").alias("outstanding"))
