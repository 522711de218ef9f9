"""Resizing live state: a checkpoint freezes its shuffle partitions, so a resize starts a new
query generation at the schedule's switch time while the old one drains."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ledger.shards import Schedule
from .microbatch import Engine


def route(events: DataFrame, event_ts: str, schedule: Schedule) -> list[DataFrame]:
    """Events of each generation, by the time inside the id: a repeated delivery goes where the first went."""
    out = []
    for i in schedule:
        own = F.col(event_ts) >= i.start
        out.append(events.where(own if i.end is None else own & (F.col(event_ts) < i.end)))
    return out


def drained(schedule: Schedule, floor_us: int) -> list[int]:
    """Generations that no admissible event can reach any more: their queries may stop."""
    return [n for n, i in enumerate(schedule) if i.end is not None and i.end <= floor_us]


class Generations:
    """Engines of successive generations on one ledger: each event goes to the generation that the time
    inside its id names, so the hand-over needs no pause and no id is ever in two generations.

    ``make`` builds the engine of a generation (its own root, the common ledger). A generation that no
    admissible event can reach any more, and in which nothing waits, is ended.
    """

    def __init__(self, make: Callable[[int], Engine], schedule: Schedule, event_ts: str):
        self.make, self.schedule, self.event_ts = make, schedule, event_ts
        self.engines: dict[int, Engine] = {}
        self.ended: set[int] = set()

    def step(self, batch: DataFrame, batch_id: int) -> None:
        for n, part in enumerate(route(batch, self.event_ts, self.schedule)):
            if n not in self.ended and (n in self.engines or not part.isEmpty()):
                if n not in self.engines:
                    self.engines[n] = self.make(n)
                self.engines[n].step(part, batch_id)

    def sweep(self) -> None:
        for n, engine in self.engines.items():
            if n not in self.ended:
                engine.sweep()

    def end_drained(self, floor_us: int) -> set[int]:
        for n in drained(self.schedule, floor_us):
            waiting = self.engines[n].parked() if n in self.engines else None
            if waiting is None or waiting.isEmpty():
                self.ended.add(n)
        return self.ended

    def output(self) -> DataFrame:
        parts = [e.output().withColumn("generation", F.lit(n)) for n, e in sorted(self.engines.items())]
        return reduce(DataFrame.unionByName, parts)
