"""A ledger of one writer on a shared folder: numbered batches, tombstones.

Every attempt of a batch has a folder of its own, and the batch's marker names the
one that counts; so readers see a batch whole, before and after it is run again, and
a repeated batch leaves the ledger as it was. Releases are tombstone rows. Paths go
through Hadoop's file system, so any store that Spark reads will do. Several engines
share a ``ShardedLedger`` instead.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..io.files import Folder

ENTRY = "fid string, event_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>, op string"


class LedgerStore:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        self.markers = Folder(spark, path)

    def committed(self) -> list[int]:
        """Batches with a marker, in order."""
        return sorted(int(n[5:]) for n in self.markers.names() if n.startswith("done-"))

    def _data(self, batch_id: int) -> str:
        return f"{self.path}/batch_id={batch_id}/{self.markers.text(f'done-{batch_id}')}"

    def commit(self, batch_id: int, entries: DataFrame, op: str = "claim") -> None:
        """Write a batch whole, to a place of its own, then point its marker there."""
        attempt = uuid.uuid4().hex
        before = self.markers.text(f"done-{batch_id}")
        entries.select(F.col("fid").cast("string"), "event_ts_us", "token", F.lit(op).alias("op")).write.parquet(f"{self.path}/batch_id={batch_id}/{attempt}")
        self.markers.replace(f"done-{batch_id}", attempt)
        if before:
            self.markers.delete(f"batch_id={batch_id}/{before}")

    def release(self, batch_id: int, lost: DataFrame) -> None:
        self.commit(batch_id, lost.select("fid", F.lit(0).cast("long").alias("event_ts_us"), F.lit(None).cast("struct<worker:string,process:bigint,ts_us:bigint>").alias("token")), "release")

    def read(self, before: int | None = None) -> DataFrame:
        """Current entries ``fid, event_ts_us, token, batch_id``: the last operation of each id decides."""
        ids = [b for b in self.committed() if before is None or b < before]
        if not ids:
            return self.spark.createDataFrame([], ENTRY.replace(", op string", ", batch_id long"))
        rows = self.spark.read.schema(ENTRY).parquet(*[self._data(b) for b in ids])
        rows = rows.withColumn("batch_id", F.regexp_extract(F.col("_metadata.file_path"), r"/batch_id=(\d+)/", 1).cast("long"))
        last = rows.groupBy("fid").agg(F.max_by(F.struct("event_ts_us", "token", "op", "batch_id"), F.col("batch_id")).alias("x")).select("fid", "x.*")
        return last.where("op = 'claim'").drop("op")

    def compact(self, batch_id: int, floor_us: int | None = None) -> None:
        """All live entries (from the floor on) as one new batch; older batches go."""
        old = self.committed()
        live = self.read()
        if floor_us is not None:
            live = live.where(F.col("event_ts_us") >= floor_us)
        self.commit(batch_id, live)
        for b in old:
            if b != batch_id:
                self.markers.delete(f"done-{b}")
                self.markers.delete(f"batch_id={b}")


def sizes_over_time(entries: DataFrame, retention_us: int, key: list[str], step_us: int) -> DataFrame:
    """Live entries by key at every ``step_us``: arrivals within the last ``retention_us``.

    Arrivals and expiries are +1 and -1 at their steps; a running sum needs no range join.
    """
    step = lambda c: (F.floor(c / step_us) + 1).cast("long")
    plus = entries.select(*key, step(F.col("event_ts_us")).alias("step"), F.lit(1).alias("d"))
    minus = entries.select(*key, step(F.col("event_ts_us") + retention_us).alias("step"), F.lit(-1).alias("d"))
    change = plus.unionByName(minus).groupBy(*key, "step").agg(F.sum("d").alias("d"))
    w = Window.partitionBy(*key).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    return change.select(*key, (F.col("step") * step_us).alias("at_us"), F.sum("d").over(w).alias("entries"))
