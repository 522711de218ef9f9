"""Time-effective shard schedules: where an id lives is decided by the time inside the id."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..hashing import stable_hash


@dataclass(frozen=True)
class Interval:
    start: int
    end: int | None
    n_shards: int


Schedule = tuple[Interval, ...]


def validate(schedule: Schedule, earlier: Schedule | None = None, now: int | None = None) -> None:
    """Contiguous, non-empty, positive; and nothing before ``now`` differs from an earlier version."""
    for a, b in zip(schedule, schedule[1:]):
        if a.end != b.start:
            raise ValueError(f"a gap or an overlap at {a.end} and {b.start}")
    if not schedule or schedule[-1].end is not None or any(i.n_shards < 1 or (i.end is not None and i.end <= i.start) for i in schedule):
        raise ValueError("intervals must be positive, the last one open")
    if earlier is not None and now is not None:
        past = lambda s: [(i.start, i.n_shards) for i in s if i.start <= now]
        if past(schedule) != past(earlier):
            raise ValueError("the past of a schedule never changes")


def resize(schedule: Schedule, now: int, skew: int, n_shards: int, strict: bool = False) -> Schedule:
    """Growth or shrinkage from ``now + skew`` on (one later if ``strict``)."""
    switch = now + skew + int(strict)
    last = schedule[-1]
    if n_shards < 1 or switch <= last.start:
        raise ValueError("the switch must come after the last one, to at least one shard")
    out = (*schedule[:-1], Interval(last.start, switch, last.n_shards), Interval(switch, None, n_shards))
    validate(out, schedule, now)
    return out


def shard_of(key: Column | str, n: int, salt: str | None = None) -> Column:
    return stable_hash(salt, key) % n


def shard_at(key: Column | str, event_ts: Column | str, schedule: Schedule, salt: str | None = None) -> tuple[Column, Column]:
    """Epoch and shard of an id. Schedules have few intervals, so they fold into one CASE."""
    ts = F.col(event_ts) if isinstance(event_ts, str) else event_ts
    h = stable_hash(salt, key)
    epoch = reduce(lambda rest, x: F.when(ts >= x[1].start, x[0]).otherwise(rest), list(enumerate(schedule))[1:], F.lit(0))
    shard = reduce(lambda rest, i: F.when(ts >= i.start, h % i.n_shards).otherwise(rest), schedule[1:], h % schedule[0].n_shards)
    return epoch.cast("int"), shard


def naive_resize(ids: DataFrame, key: str, before: int, after: int, salt: str | None = None) -> DataFrame:
    """What a plain change of the modulus does: ids that move, each a duplicate if claimed again."""
    moved = shard_of(key, before, salt) != shard_of(key, after, salt)
    return ids.agg(F.count("*").alias("ids"), F.coalesce(F.sum(moved.cast("long")), F.lit(0)).alias("moved"))


def balance(df: DataFrame, part: Column, name: str = "part") -> DataFrame:
    """Rows for each part."""
    return df.groupBy(part.alias(name)).agg(F.count("*").alias("n"))
