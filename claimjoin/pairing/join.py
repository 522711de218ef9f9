"""The join itself and the five-step pipeline as one plan."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ledger import claims
from ..spec import JoinConfig, StreamSpec
from .hooks import Combine, Hook


def _nested(primary: DataFrame, spec: StreamSpec) -> DataFrame:
    return primary.select(F.col(spec.pid).alias("_pid"), F.struct(*primary.columns).alias("primary"))


def join_events(foreign: DataFrame, primary: DataFrame, spec: StreamSpec, hook: Hook | None = None) -> DataFrame:
    """Each foreign event with a full copy of its primary event.

    Foreign events are few against primary ones, so references that are null never
    reach the exchange and AQE may broadcast the foreign side.
    """
    spec.check(foreign.columns, primary.columns)
    pairs = foreign.where(F.col(spec.ref).isNotNull()).join(_nested(primary, spec), F.col(spec.ref) == F.col("_pid")).drop("_pid")
    out = (hook or Combine()).apply(pairs)
    return out.where(~F.col("_skip")).drop("_skip") if "_skip" in out.columns else out


def split_joinable(foreign: DataFrame, primary: DataFrame, spec: StreamSpec) -> tuple[DataFrame, DataFrame]:
    """Foreign events with and without a primary event."""
    keys = primary.select(F.col(spec.pid).alias("_pid"))
    on = F.col(spec.ref) == F.col("_pid")
    return foreign.join(keys, on, "left_semi"), foreign.join(keys, on, "left_anti")


def join_when_ready(foreign: DataFrame, primary: DataFrame, spec: StreamSpec, f_arrival: str, p_arrival: str) -> DataFrame:
    """The pair is complete when the later of the two has arrived, whichever it is."""
    p = primary.select(F.col(spec.pid).alias("_pid"), F.col(p_arrival).alias("_p_arrival"))
    return foreign.join(p, F.col(spec.ref) == F.col("_pid")).withColumn("join_us", F.greatest(f_arrival, "_p_arrival")).drop("_pid")


def lag_profile(foreign: DataFrame, primary: DataFrame, spec: StreamSpec, step_us: int) -> DataFrame:
    """Histogram of foreign minus primary time, in steps; the join has no condition on it."""
    p = primary.select(F.col(spec.pid).alias("_pid"), F.col(spec.p_ts).alias("_p_ts"))
    step = F.floor((F.col(spec.f_ts) - F.col("_p_ts")) / step_us).cast("long")
    return foreign.join(p, F.col(spec.ref) == F.col("_pid")).groupBy(step.alias("lag_step")).agg(F.count("*").alias("n"))


@dataclass
class StepResult:
    """One step's verdicts, and what follows from them."""

    verdicts: DataFrame

    def joined(self) -> DataFrame:
        return self.verdicts.where(F.col("verdict").isin(claims.WON, claims.WON_RETRY))

    def new_claims(self) -> DataFrame:
        return claims.new_entries(self.verdicts)

    def parked(self) -> DataFrame:
        return self.verdicts.where("verdict = 'WAITING'")


def run_step(foreign: DataFrame, primary: DataFrame, spec: StreamSpec, cfg: JoinConfig, ledger: DataFrame | None = None, floor_us: int | None = None, now_us: int | None = None, hook: Hook | None = None) -> StepResult:
    """Pre-check, primary lookup, hook, claim: one join to the primary, one to the ledger, one verdict.

    The ledger join and the conflicts of the batch share the exchange by id.

    Verdicts: ``ALREADY`` (the pre-check), ``WAITING`` (no primary yet), ``SKIPPED`` (the
    hook; no claim is made), and those of the claim. ``foreign`` may have ``token``;
    else the worker's own with the event's time is used.
    """
    spec.check(foreign.columns, primary.columns)
    rows = foreign.withColumnRenamed(spec.fid, "fid") if spec.fid != "fid" else foreign
    if "token" not in rows.columns:
        rows = rows.withColumn("token", claims.token(F.lit(cfg.worker), F.lit(cfg.process), F.col(spec.f_ts)))
    at = F.col(spec.f_arrival) if spec.f_arrival else F.col(spec.f_ts)
    rows = rows.withColumn("event_ts_us", F.col(spec.f_ts)).withColumn("request_ts_us", at)
    p = _nested(primary if now_us is None or spec.p_arrival is None else primary.where(F.col(spec.p_arrival) <= now_us), spec)
    rows = rows.join(p, F.col(spec.ref) == F.col("_pid"), "left").drop("_pid").withColumn("_found", F.col("primary").isNotNull())
    already = F.lit(None).cast("string")
    held = already
    if ledger is not None:
        rows = rows.join(ledger.select("fid", F.col("token").alias("_held"), F.lit(True).alias("_there")), "fid", "left")
        held = claims.held_state(cfg.tokens)
        if cfg.precheck:
            already = F.when(F.col("_there"), "ALREADY")
    marked = rows if hook is None else hook.mark(rows)
    if marked is None:  # business code that must see pairs only
        pairs, rest = hook.apply(rows.where("_found")), rows.where("not _found")
        marked = pairs.unionByName(rest, allowMissingColumns=True)
    skip = F.when(F.col("_skip"), "SKIPPED") if "_skip" in marked.columns else F.lit(None).cast("string")
    old = F.lit(None).cast("string") if floor_us is None else F.when(F.col("event_ts_us") < floor_us, claims.TOO_OLD)
    state = F.coalesce(already, F.when(~F.col("_found"), "WAITING"), skip, F.when(F.col("fid").isNull(), claims.BAD_ID), old, held)
    out = claims.decide(marked.withColumn("_state", state).drop("_held", "_there", "_skip", "_found"), cfg.tokens)
    if "primary" in out.columns:
        out = out.withColumn("primary", F.when(F.col("verdict") != "ALREADY", F.col("primary")))
    return StepResult(out)


def run_many(pairs: dict[str, tuple[DataFrame, DataFrame, StreamSpec]], ledger: DataFrame | None = None, cfg: JoinConfig = JoinConfig()) -> DataFrame:
    """Verdicts ``pair, fid, ref, verdict`` of several stream pairs on one ledger.

    Ids of the pairs are kept apart by the pair's name before them, in the ledger too.
    """
    out = None
    for name, (f, p, s) in sorted(pairs.items()):
        named = f.withColumn(s.fid, F.concat_ws("/", F.lit(name), F.col(s.fid).cast("string")))
        one = run_step(named, p, s, cfg, ledger).verdicts.select(F.lit(name).alias("pair"), "fid", F.col(s.ref).cast("string").alias("ref"), "event_ts_us", "token", "verdict")
        out = one if out is None else out.unionByName(one)
    return out


def assign_worker(fid: str, workers: int):
    """Any worker may take any event: plain hash."""
    from ..hashing import stable_hash

    return stable_hash("p1", fid) % workers
