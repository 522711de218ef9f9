"""Retries with back-off, in closed form over the policy's attempt times."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..hashing import stable_hash
from ..spec import MICROS, RetryPolicy

JOINED, ORPHAN, PENDING = "JOINED", "ORPHAN", "PENDING"


def _offsets(policy: RetryPolicy) -> Column:
    return F.array(*[F.lit(x).cast("bigint") for x in policy.offsets_us()])


def first_success(arrival: Column, ready: Column, policy: RetryPolicy) -> Column:
    """Time of the first attempt at or after ``ready``; null if no attempt is late enough."""
    return F.array_min(F.filter(F.transform(_offsets(policy), lambda o: arrival + o), lambda t: t >= ready))


def attempts_needed(arrival: Column, ready: Column, policy: RetryPolicy) -> Column:
    """Number of that attempt, from 0; ``max_tries`` if none succeeds."""
    return F.size(F.filter(_offsets(policy), lambda o: arrival + o < ready))


def attempts(rows: DataFrame, arrival: str, ready: str, policy: RetryPolicy) -> DataFrame:
    """Add ``try_us`` and ``n_tries`` (attempts that failed before it)."""
    a, r = F.col(arrival), F.col(ready)
    return rows.withColumn("try_us", first_success(a, r, policy)).withColumn("n_tries", attempts_needed(a, r, policy))


def outcome(rows: DataFrame, arrival: str, ready: str, event_ts: str, policy: RetryPolicy, now_us: int | None = None) -> DataFrame:
    """``status`` of every event: joined, orphan (tries used up *and* old enough), or pending.

    An event whose tries are used up while it is young keeps retrying in gaps of the
    last one until its age passes the threshold; ``given_up_us`` says when.
    """
    offsets = policy.offsets_us()
    gap = max(1, offsets[-1] - offsets[-2]) if len(offsets) > 1 else MICROS
    last = F.col(arrival) + offsets[-1]
    old = F.col(event_ts) + round(policy.orphan_age * MICROS)
    extra = F.greatest(F.lit(0), F.ceil((old + 1 - last) / gap)).cast("bigint")
    give_up = last + extra * gap
    late = F.when(F.col(ready) <= give_up, last + F.greatest(F.lit(0), F.ceil((F.col(ready) - last) / gap)).cast("bigint") * gap)
    rows = rows.withColumn("join_us", F.coalesce(first_success(F.col(arrival), F.col(ready), policy), late)).withColumn("given_up_us", F.when(F.col("join_us").isNull(), give_up))
    done = F.when(F.col("join_us").isNotNull(), JOINED).otherwise(ORPHAN)
    if now_us is not None:
        done = F.when(F.coalesce("join_us", "given_up_us") > now_us, PENDING).otherwise(done)
    return rows.withColumn("status", done)


def worker_of(fid: Column | str, attempt: Column, workers: int) -> Column:
    """A retry goes to another worker: hash of id and attempt."""
    return stable_hash("worker", fid, attempt) % workers


def park(rows: DataFrame, path: str) -> None:
    """Write parked events; they survive a restart of the feeder."""
    rows.write.mode("append").parquet(path)


def unpark(parked: DataFrame, now_us: int) -> DataFrame:
    """Parked events whose next attempt is due."""
    return parked.where(F.col("next_try_us") <= now_us)
