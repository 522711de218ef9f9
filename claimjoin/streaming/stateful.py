"""Keyed engine: one stateful operator by reference holds primary, waiting events and claims.

A foreign id determines its reference, so claims can live with the reference's key
and the join needs one exchange instead of two.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import BooleanType, DataType, LongType, StringType, StructField, StructType

class Pairing(StatefulProcessor):
    """Input rows: ``key`` (the reference), ``side`` (p or f), ``id``, ``value``.

    Whether a primary is there is kept apart from its value, which may be null.
    """

    def __init__(self, ttl_ms: int | None, orphan_ms: int, id_type: DataType, value_type: DataType):
        self.ttl_ms, self.orphan_ms, self.id_type, self.value_type = ttl_ms, orphan_ms, id_type, value_type

    def init(self, handle: StatefulProcessorHandle) -> None:
        ids = StructType([StructField("fid", self.id_type)])
        self.handle = handle
        self.primary = handle.getValueState("primary", StructType([StructField("there", BooleanType()), StructField("value", self.value_type)]), self.ttl_ms)
        self.waiting = handle.getListState("waiting", ids, self.ttl_ms)
        self.claimed = handle.getMapState("claimed", ids, StructType([StructField("n", LongType())]), self.ttl_ms)

    def handleInputRows(self, key, rows: Iterator[Row], timerValues) -> Iterator[Row]:
        ref = key[0]
        fresh: list = []
        there = self.primary.exists()
        value = self.primary.get()[1] if there else None
        for row in rows:
            if row.side == "p":
                there, value = True, row.value
                self.primary.update((True, value))
            else:
                fresh.append(row.id)
        if not there:
            for fid in fresh:
                self.waiting.appendValue((fid,))
            if fresh and self.orphan_ms:
                self.handle.registerTimer(timerValues.getCurrentProcessingTimeInMs() + self.orphan_ms)
            return
        held = [w[0] for w in self.waiting.get()] if self.waiting.exists() else []
        if held:
            self.waiting.clear()
        for fid in held + fresh:
            if not self.claimed.containsKey((fid,)):
                self.claimed.updateValue((fid,), (1,))
                yield Row(fid=fid, ref=ref, status="JOINED", p_value=value)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[Row]:
        if not self.primary.exists() and self.waiting.exists():
            for w in list(self.waiting.get()):
                yield Row(fid=w[0], ref=key[0], status="ORPHAN", p_value=None)
            self.waiting.clear()

    def close(self) -> None:
        pass


def keyed_join(foreign: DataFrame, primary: DataFrame, ttl_ms: int | None = 3 * 86_400_000, orphan_ms: int = 0) -> DataFrame:
    """``foreign``: ``fid, ref``; ``primary``: ``pid, value``; ids and values of any type that state can hold
    (a whole event as a struct). Null references and ids never become one giant key.

    State expiry and orphan timers follow processing time, which keeps a query running
    for good; with neither (``ttl_ms`` None, ``orphan_ms`` 0) it ends with its input.
    """
    timed = "ProcessingTime" if ttl_ms or orphan_ms else "None"
    id_type, value_type, key_type = foreign.schema["fid"].dataType, primary.schema["value"].dataType, foreign.schema["ref"].dataType
    f = foreign.where("ref is not null and fid is not null").select(F.col("ref").alias("key"), F.lit("f").alias("side"), F.col("fid").alias("id"), F.lit(None).cast(value_type).alias("value"))
    p = primary.where("pid is not null").select(F.col("pid").cast(key_type).alias("key"), F.lit("p").alias("side"), F.lit(None).cast(id_type).alias("id"), F.col("value").alias("value"))
    out = StructType([StructField("fid", id_type), StructField("ref", key_type), StructField("status", StringType()), StructField("p_value", value_type)])
    return f.unionByName(p).groupBy("key").transformWithState(statefulProcessor=Pairing(ttl_ms, orphan_ms, id_type, value_type), outputStructType=out, outputMode="Append", timeMode=timed)
