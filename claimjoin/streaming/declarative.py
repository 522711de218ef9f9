"""Joins and dedup declared to the engine, with event-time watermarks.

The watermark plays the retention floor: disorder between inputs must stay below it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def interval_join(foreign: DataFrame, primary: DataFrame, delay: str, before: str, how: str = "inner") -> DataFrame:
    """Stream-stream join of ``fid, ref, f_ts`` and ``pid, p_ts`` with ``p_ts`` at most ``before`` earlier.

    ``leftOuter`` adds orphans once the watermark has passed them.
    """
    f = foreign.withWatermark("f_ts", delay)
    p = primary.withWatermark("p_ts", delay)
    return f.join(p, F.expr(f"ref = pid AND p_ts <= f_ts AND p_ts >= f_ts - interval {before}"), how)


def at_most_once(joined: DataFrame, key: str = "fid") -> DataFrame:
    """Drop repeated ids within the watermark; one event time column may be left."""
    return joined.drop("p_ts").dropDuplicatesWithinWatermark([key])


def windowed_counts(stream: DataFrame, ts: str, delay: str, width: str, slide: str | None = None) -> DataFrame:
    """Events in tumbling or sliding windows."""
    return stream.withWatermark(ts, delay).groupBy(F.window(ts, width, slide or width)).agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, ts: str, delay: str, gap: str, key: str) -> DataFrame:
    """Events of a key in sessions closed by a gap."""
    return stream.withWatermark(ts, delay).groupBy(F.session_window(ts, gap), key).agg(F.count("*").alias("n"))


def enrich(stream: DataFrame, static: DataFrame, ref: str, key: str, how: str = "inner") -> DataFrame:
    """A stream joined to a table that is read anew for every micro-batch."""
    return stream.join(static, stream[ref] == static[key], how)


def union(streams: list[DataFrame]) -> DataFrame:
    """Several streams of one kind as one."""
    out = streams[0]
    for more in streams[1:]:
        out = out.unionByName(more)
    return out
