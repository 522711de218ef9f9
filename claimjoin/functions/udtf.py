"""Table functions for SQL users."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="attempt: int, offset_us: bigint")
class AttemptTimes:
    """``attempt_times(base, factor, n)``: offsets of retry attempts."""

    def eval(self, base: float, factor: float, n: int) -> Iterator[tuple[int, int]]:
        at, gap = 0.0, float(base)
        for k in range(n):
            yield k, round(at * 1_000_000)
            at += gap
            gap *= float(factor)


@udtf(returnType="server: string, process: int, ts_us: bigint")
class ParseEventId:
    """``parse_event_id_rows(id)``: the parts of an event id; no row for a malformed or null one."""

    def eval(self, event_id: str | None) -> Iterator[tuple[str, int, int]]:
        parts = (event_id or "").split(":")
        if len(parts) == 3 and all(p.isascii() and p.isdigit() for p in parts[1:]):
            yield parts[0], int(parts[1]), int(parts[2])


def register(spark: SparkSession) -> None:
    spark.udtf.register("attempt_times", AttemptTimes)
    spark.udtf.register("parse_event_id_rows", ParseEventId)
