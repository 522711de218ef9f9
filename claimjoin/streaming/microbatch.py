"""The main engine: micro-batches that claim, then write, under a token of their own.

One step takes a batch's events and the parked ones that are due, leaves out what
is claimed or too old, looks the primaries up, claims in the shared ledger and then
writes what the ledger holds under this step's token. The token is stored before
anything is claimed, so a step that runs again after a failure presents the same
one: what it had claimed it writes, and its output partition is replaced. Nothing is
lost between the sinks and nothing doubled, also not when one batch holds an id
twice, when a parked event is delivered again, or when another site's engine claims
at the same time.

Events without a primary are parked with their next try, by the back-off policy,
and become orphans after all tries and an age. A step without new input (``sweep``,
or the heartbeat of a running query) tries those that are due. Only this engine
repeats joins; the ledger repeats claims.

With a trusted clock the retention floor moves, older events are refused, and
compaction drops their ids; without one nothing ever expires.
"""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..io.files import Folder
from ..ledger import claims
from ..ledger.sharded import ONE, ShardedLedger
from ..ledger.shards import Schedule
from ..pairing.join import _nested
from ..spec import MICROS, JoinConfig, StreamSpec

STATES = ("BAD_ID", "TOO_OLD", "ALREADY", "WAITING", "FOUND")


@dataclass
class Engine:
    spark: SparkSession
    root: str
    spec: StreamSpec
    #: All primaries, or (given the references asked for) those that may match them.
    primary: Callable[..., DataFrame]
    cfg: JoinConfig = JoinConfig()
    query: str = "q"
    fail_after_claim: int | None = None
    #: Folder of the ledger, shared by the engines of all sites; the engine's own if None.
    ledger: str | None = None
    schedule: Schedule = ONE
    clock: Callable[[], int] | None = None
    #: Compact the ledger every so many steps; 0: never.
    compact_every: int = 0
    asks: bool = False

    def __post_init__(self) -> None:
        self.store = ShardedLedger(self.spark, self.ledger or f"{self.root}/ledger", self.schedule)
        self.marks = Folder(self.spark, f"{self.root}/marks")
        # every engine object is one life of its worker; the next one ends it
        self.life = len(self.marks.names("lives"))
        while not self.marks.create(f"lives/{self.life:06d}", str(self._now())):
            self.life += 1

    def _now(self) -> int:
        return self.clock() if self.clock else int(time.time() * MICROS)

    def _position(self, name: str) -> tuple[int, int]:
        """Number of the step called ``name`` and of the one whose parked events it takes."""
        text = self.marks.text("state")
        last = json.loads(text) if text else {"name": "", "step": 0}
        return (last["step"], last["step"] - 1) if last["name"] == name else (last["step"] + 1, last["step"])

    def _pin(self, name: str) -> dict:
        """Token and schedule version of a step, stored before its first claim."""
        self.marks.create(f"steps/{name}", json.dumps({"process": self.life, "ts_us": self._now(), "version": self.store.version()}))
        return json.loads(self.marks.text(f"steps/{name}") or "{}")

    def _read(self, kind: str, step: int) -> DataFrame | None:
        at = f"{kind}/step={step}"
        folder = Folder(self.spark, self.root)
        return self.spark.read.parquet(f"{self.root}/{at}") if folder.exists(f"{at}/_SUCCESS") else None

    def _write(self, rows: DataFrame, kind: str, step: int) -> DataFrame:
        at = f"{self.root}/{kind}/step={step}"
        rows.write.mode("overwrite").parquet(at)
        return self.spark.read.schema(rows.schema).parquet(at)

    def step(self, batch: DataFrame, batch_id: int) -> None:
        self._step(batch, f"b{batch_id}", self.fail_after_claim == batch_id)

    def sweep(self) -> None:
        """One step without new input: parked events that are due are tried again."""
        self._step(None, f"r{uuid.uuid4().hex}", False)

    def _step(self, batch: DataFrame | None, name: str, fail: bool) -> None:
        k, before = self._position(name)
        parked = self._read("parked", before)
        if batch is None and parked is None:
            return
        pin = self._pin(name)
        now = self._now()
        own = claims.token(F.lit(self.query), F.lit(pin["process"]), F.lit(pin["ts_us"]))
        spec = self.spec
        rows = parked.where(F.col("_next_us") <= now).drop("_next_us") if parked is not None else None
        if batch is not None:
            fresh = batch.withColumn("_first_us", F.lit(now).cast("long")).withColumn("_tries", F.lit(0))
            rows = fresh if rows is None else fresh.unionByName(rows)
        columns = [c for c in rows.columns if c != spec.fid]
        # one candidate an id: the parked one, which has tried before, or the first delivered
        rows = rows.groupBy(spec.fid).agg(F.min_by(F.struct(*columns), F.struct("_first_us", spec.f_ts)).alias("_x")).select(spec.fid, "_x.*")
        floor = self.store.advance_floor(now, self.cfg.retention_us) if self.clock else None
        rows = rows.withColumn("_id", F.col(spec.fid).cast("string"))
        held = self.store.read().select(F.col("fid").alias("_id"), F.col("token").alias("_held"), F.lit(True).alias("_there"))
        rows = rows.join(held, "_id", "left").withColumn("_mine", F.coalesce(F.col("_held") == own, F.lit(False)))
        settled = F.when(F.col("_id").isNull(), "BAD_ID").when(F.col("_mine"), None)
        if floor is not None:
            settled = settled.when(F.col(spec.f_ts) < floor, "TOO_OLD")
        settled = settled.when(F.col("_there"), "ALREADY")
        rows = rows.withColumn("_state", settled)
        asked = F.when(F.col("_state").isNull(), F.col(spec.ref))
        primaries = self.primary(rows.where("_state is null").select(spec.ref)) if self.asks else self.primary()
        p = _nested(primaries, spec)
        found = rows.withColumn("_ask", asked).join(p, F.col("_ask") == F.col("_pid"), "left").drop("_pid", "_ask", "_held", "_there")
        found = found.withColumn("_state", F.coalesce("_state", F.when(F.col("primary").isNull(), "WAITING").otherwise("FOUND")))
        work = self._write(found, "work", k)
        wanted = work.where("_state = 'FOUND'")
        entries = wanted.select(F.col("_id").alias("fid"), F.col(spec.f_ts).cast("long").alias("event_ts_us"), own.alias("token"))
        self.store.claim(entries, pin["version"])
        if fail:
            self.fail_after_claim = None
            raise RuntimeError("planned failure between claim and output")
        # the ledger decides what is written: all that it holds under this token, each id once
        won = self.store.read().where(F.col("token") == own).select(F.col("fid").alias("_id"))
        out = wanted.join(won, "_id").drop("_id", "_mine", "_state", "_first_us", "_tries").withColumn("joined_us", F.lit(now).cast("long"))
        self._write(out, "output", k)
        waiting = work.where("_state = 'WAITING'").drop("_id", "_mine", "_state", "primary").withColumn("_tries", F.col("_tries") + 1)
        over = (F.col("_tries") >= self.cfg.retry.max_tries) & (F.lit(now) - F.col(spec.f_ts) > round(self.cfg.retry.orphan_age * MICROS))
        self._write(waiting.where(over), "orphans", k)
        kept = waiting.where(~over).withColumn("_next_us", self._next_try())
        if parked is not None:
            kept = kept.unionByName(parked.where(F.col("_next_us") > now))
            columns = [c for c in kept.columns if c != spec.fid]
            kept = kept.groupBy(spec.fid).agg(F.min_by(F.struct(*columns), F.struct("_first_us", "_next_us")).alias("_x")).select(spec.fid, "_x.*")
        self._write(kept, "parked", k)
        counts = work.groupBy("_state").agg(F.count("*").alias("n")).withColumn("at_us", F.lit(now).cast("long"))
        self._write(counts, "counts", k)
        if self.compact_every and k % self.compact_every == 0:
            self.store.compact()
        self.marks.replace("state", json.dumps({"name": name, "step": k}))
        folder = Folder(self.spark, self.root)
        for kind in ("work", "parked"):
            folder.delete(f"{kind}/step={k - 2}")

    def _next_try(self):
        """Time of the try after ``_tries`` failed ones: the policy's, then steps of its last gap."""
        offsets = self.cfg.retry.offsets_us()
        gap = max(1, offsets[-1] - offsets[-2]) if len(offsets) > 1 else MICROS
        known = F.array(*[F.lit(x).cast("long") for x in offsets])
        beyond = F.lit(offsets[-1]) + (F.col("_tries") - len(offsets) + 1) * gap
        return F.col("_first_us") + F.coalesce(F.get(known, F.col("_tries")), beyond)

    def start(self, foreign: DataFrame, heartbeat: str | None = None, **trigger) -> StreamingQuery:
        """Run on a stream. With a ``heartbeat`` (such as ``1 second``) steps happen without new
        events too, so parked ones are tried on an idle stream."""
        if heartbeat is not None:
            ticks = self.spark.readStream.format("rate").option("rowsPerSecond", 1).load().where("value < 0")
            foreign = foreign.unionByName(ticks.select(*[F.lit(None).cast(f.dataType).alias(f.name) for f in foreign.schema.fields]))
            trigger = trigger or {"processingTime": heartbeat}
        return foreign.writeStream.foreachBatch(self.step).option("checkpointLocation", f"{self.root}/checkpoint").trigger(**(trigger or {"availableNow": True})).start()

    # ---------------------------------------------------------------- results

    def output(self) -> DataFrame:
        """All joined events, with ``step`` and ``joined_us``."""
        return self.spark.read.parquet(f"{self.root}/output")

    def parked(self) -> DataFrame | None:
        text = self.marks.text("state")
        return self._read("parked", json.loads(text)["step"]) if text else None

    def orphans(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/orphans")

    def counts(self) -> DataFrame:
        """Events of each step by what became of them: ``step, at_us, _state, n``."""
        return self.spark.read.parquet(f"{self.root}/counts")

    def lives(self) -> DataFrame:
        """``worker, process, start_us, end_us``: a life ends when the next begins."""
        starts = [int(self.marks.text(f"lives/{n}") or 0) for n in self.marks.names("lives")]
        rows = [(self.query, k, s, starts[k + 1] if k + 1 < len(starts) else None) for k, s in enumerate(starts)]
        return self.spark.createDataFrame(rows, "worker string, process long, start_us long, end_us long")

    def clear_tokens(self, checkpoint: str) -> StreamingQuery:
        """The continuous clean-up: as rows appear in the output, their ledger entries lose the token."""
        spec, store = self.spec, self.store

        def clear(rows: DataFrame, _: int) -> None:
            gone = rows.select(F.col(spec.fid).cast("string").alias("fid"), F.col(spec.f_ts).cast("long").alias("event_ts_us"), F.lit(None).cast("struct<worker:string,process:bigint,ts_us:bigint>").alias("token"))
            store.append(gone.dropDuplicates(["fid"]), "clear")

        stream = self.spark.readStream.schema(self.output().drop("step").schema).option("recursiveFileLookup", "true").parquet(f"{self.root}/output")
        return stream.writeStream.foreachBatch(clear).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def prefix_guarantees(output: DataFrame, joinable: DataFrame, f_ts: str, within_us: int) -> DataFrame:
    """After each step: rows and duplicates so far, and the share of the joinable events that
    were written within ``within_us`` of their time. One row a step."""
    from pyspark.sql import Window

    total = joinable.select("fid").distinct().count()
    w = Window.partitionBy("fid").orderBy("step", "joined_us")
    first = output.withColumn("_n", F.row_number().over(w))
    by = first.groupBy("step").agg(F.count("*").alias("rows"), F.sum((F.col("_n") > 1).cast("long")).alias("again"), F.sum(((F.col("_n") == 1) & (F.col("joined_us") - F.col(f_ts) <= within_us)).cast("long")).alias("soon"))
    so_far = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)  # one row a step
    return by.select("step", F.sum("rows").over(so_far).alias("rows"), F.sum("again").over(so_far).alias("duplicates"), (F.sum("soon").over(so_far) / F.lit(max(1, total))).alias("share_within"))
