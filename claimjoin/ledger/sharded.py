"""The live ledger: shards with their own commit sequences, shared by any number of engines.

Entries of one attempt are written once, a folder for each shard; they count for a
shard when the marker with the shard's next number exists. A marker is created or
not, never replaced, so of two engines that commit to a shard at once one fails,
reads what the other committed and offers what is left. Shards are independent: a
conflict in one touches no other. A batch pins the schedule's version that it began
with; old versions stay, and no version changes the past.

Operations are rows too: ``claim``, ``clear`` (the token goes, the id stays) and
``release`` (the id may be claimed again). The last one of an id decides. Compaction
writes a shard's live entries from the floor on as a new base, and readers begin at
the last base; so what a batch reads is bounded by retention, not by age.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..io.files import Folder
from .shards import Interval, Schedule, shard_at, validate

ENTRY = "fid string, event_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>, op string"
ONE: Schedule = (Interval(-(1 << 62), None, 4),)


class ShardedLedger:
    def __init__(self, spark: SparkSession, path: str, schedule: Schedule = ONE):
        self.spark, self.path = spark, path
        self.markers, self.versions, self.floors = (Folder(spark, f"{path}/{x}") for x in ("commits", "schedule", "floor"))
        if not self.versions.names():
            self.versions.create("000000", json.dumps([[i.start, i.end, i.n_shards] for i in schedule]))

    # ---------------------------------------------------------------- schedule and floor

    def version(self) -> int:
        return int(self.versions.names()[-1])

    def schedule(self, version: int | None = None) -> Schedule:
        text = self.versions.text(f"{self.version() if version is None else version:06d}")
        return tuple(Interval(*x) for x in json.loads(text or "[]"))

    def set_schedule(self, schedule: Schedule, now_us: int) -> int:
        """A new version; what lies before ``now_us`` may not differ from the last one."""
        last = self.version()
        validate(schedule, self.schedule(last), now_us)
        if not self.versions.create(f"{last + 1:06d}", json.dumps([[i.start, i.end, i.n_shards] for i in schedule])):
            raise RuntimeError("another version was stored meanwhile")
        return last + 1

    def floor(self) -> int | None:
        found = [int(n) for n in self.floors.names()]
        return max(found) if found else None

    def advance_floor(self, now_us: int, retention_us: int) -> int:
        """The floor never goes back, whoever is in charge."""
        was, to = self.floor(), now_us - retention_us
        if was is not None and was >= to:
            return was
        self.floors.create(str(to), "")
        for n in self.floors.names():
            if int(n) < to:
                self.floors.delete(n)
        return to

    def shard(self, fid: str, event_ts: str, version: int | None = None) -> Column:
        epoch, shard = shard_at(fid, event_ts, self.schedule(version), "ledger")
        return F.concat(F.lit("e"), epoch.cast("string"), F.lit("s"), shard.cast("string"))

    # ---------------------------------------------------------------- reading

    def heads(self) -> dict[str, int]:
        """Last commit number of each shard."""
        return {s: int(names[-1]) for s in self.markers.names() if (names := self.markers.names(s))}

    def _live(self, heads: dict[str, int]) -> list[tuple[str, int, str]]:
        """Shard, number and attempt of the commits that readers need: from the last base on."""
        out = []
        for s, head in heads.items():
            found = []
            for n in reversed([int(x) for x in self.markers.names(s) if int(x) <= head]):
                kind, attempt = (self.markers.text(f"{s}/{n:010d}") or "").split()
                found.append((s, n, attempt))
                if kind == "base":
                    break
            out += found
        return out

    def read(self, heads: dict[str, int] | None = None) -> DataFrame:
        """Current entries ``fid, event_ts_us, token, shard``."""
        live = self._live(self.heads() if heads is None else heads)
        if not live:
            return self.spark.createDataFrame([], ENTRY.replace("op string", "shard string"))
        paths = [f"{self.path}/data/{a}/shard={s}" for s, _, a in live]
        rows = self.spark.read.schema(ENTRY).parquet(*paths).withColumn("_f", F.col("_metadata.file_path"))
        rows = rows.withColumn("attempt", F.regexp_extract("_f", r"/data/([^/]+)/shard=", 1)).withColumn("shard", F.regexp_extract("_f", r"/shard=([^/]+)/", 1)).drop("_f")
        order = self.spark.createDataFrame(live, "shard string, seq long, attempt string")  # commits since the last base
        rows = rows.join(F.broadcast(order), ["shard", "attempt"])
        last = rows.groupBy("fid").agg(F.max_by(F.struct("event_ts_us", "token", "op", "shard"), "seq").alias("x")).select("fid", "x.*")
        return last.where("op <> 'release'").drop("op")

    # ---------------------------------------------------------------- writing

    def _write(self, rows: DataFrame, op: str) -> tuple[str, list[str]]:
        attempt = uuid.uuid4().hex
        at = f"{self.path}/data/{attempt}"
        rows.select(F.col("fid").cast("string").alias("fid"), "event_ts_us", "token", F.lit(op).alias("op"), "shard").repartition("shard").write.partitionBy("shard").parquet(at)
        return attempt, [n[6:] for n in Folder(self.spark, at).names() if n.startswith("shard=")]

    def commit(self, rows: DataFrame, op: str, heads: dict[str, int], version: int | None = None) -> list[str]:
        """Append ``fid, event_ts_us, token`` after ``heads``; the shards in which another engine was faster."""
        attempt, shards = self._write(rows.withColumn("shard", self.shard("fid", "event_ts_us", version)), op)
        return [s for s in shards if not self._mark(s, heads.get(s, 0) + 1, "log", attempt)]

    def _mark(self, shard: str, number: int, kind: str, attempt: str) -> bool:
        return self.markers.create(f"{shard}/{number:010d}", f"{kind} {attempt}")

    def claim(self, candidates: DataFrame, version: int | None = None) -> int:
        """Insert the ids of ``fid, event_ts_us, token`` (one row an id) that no one has; rounds needed."""
        open_shards: list[str] | None = None
        for turn in range(1, 101):
            heads = self.heads()
            free = candidates.join(self.read(heads).select("fid"), "fid", "left_anti")
            if open_shards is not None:
                free = free.where(self.shard("fid", "event_ts_us", version).isin(open_shards))
            open_shards = self.commit(free, "claim", heads, version)
            if not open_shards:
                return turn
        raise RuntimeError(f"shards {open_shards} stayed contended")

    def append(self, rows: DataFrame, op: str, version: int | None = None) -> None:
        """``clear`` or ``release`` rows; repeated until no shard is contended."""
        rest, shards = rows, None
        while shards is None or shards:
            if shards:
                rest = rows.where(self.shard("fid", "event_ts_us", version).isin(shards))
            shards = self.commit(rest, op, self.heads(), version)

    def compact(self) -> None:
        """A new base of every shard: live entries at or above the floor. Older data go."""
        heads, floor = self.heads(), self.floor()
        old = self._live(heads)
        live = self.read(heads).withColumn("_s", F.col("shard"))
        if floor is not None:
            live = live.where(F.col("event_ts_us") >= floor)
        attempt, filled = self._write(live.withColumn("shard", F.col("_s")), "claim")
        for s, head in heads.items():
            if s not in filled:  # nothing is left in it: an empty base
                Folder(self.spark, f"{self.path}/data/{attempt}/shard={s}")
            if self._mark(s, head + 1, "base", attempt):
                for n in self.markers.names(s):
                    if int(n) <= head:
                        self.markers.delete(f"{s}/{n}")
                for shard, _, a in old:
                    if shard == s:
                        Folder(self.spark, f"{self.path}/data/{a}").delete(f"shard={s}")
