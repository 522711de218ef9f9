"""What a stream pair is, and the settings of the engine."""

from __future__ import annotations

from dataclasses import dataclass, field

MICROS = 1_000_000
DAY_US = 86_400 * MICROS


@dataclass(frozen=True)
class StreamSpec:
    """Column names of a pair: foreign id, its reference, the primary id, and times in microseconds."""

    fid: str = "fid"
    ref: str = "ref"
    pid: str = "pid"
    f_ts: str = "f_ts_us"
    p_ts: str = "p_ts_us"
    f_arrival: str | None = None
    p_arrival: str | None = None

    def check(self, foreign_columns: list[str], primary_columns: list[str]) -> None:
        for name, have in ((self.fid, foreign_columns), (self.ref, foreign_columns), (self.f_ts, foreign_columns), (self.pid, primary_columns), (self.p_ts, primary_columns)):
            if name not in have:
                raise ValueError(f"column {name!r} is missing; there are {have}")


@dataclass(frozen=True)
class RetryPolicy:
    """Attempt k comes ``base * (factor**k - 1) / (factor - 1)`` seconds after the first
    (``k * base`` if the factor is 1), every gap at most ``cap``; an event is an orphan
    after ``max_tries`` attempts *and* an age over ``orphan_age``."""

    base: float = 1.0
    factor: float = 2.0
    cap: float | None = None
    max_tries: int = 21
    orphan_age: float = 0.0

    def offsets_us(self) -> list[int]:
        at, gap, out = 0.0, self.base, []
        for _ in range(self.max_tries):
            out.append(round(at * MICROS))
            at += min(gap, self.cap) if self.cap is not None else gap
            gap *= self.factor
        return out


@dataclass(frozen=True)
class JoinConfig:
    """Settings of one pipeline step."""

    precheck: bool = True
    tokens: bool = True
    retention_us: int = 3 * DAY_US
    retry: RetryPolicy = field(default_factory=RetryPolicy)
    worker: str = "w0"
    process: int = 0
