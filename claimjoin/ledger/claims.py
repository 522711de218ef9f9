"""The claim ledger as relational operators: look up, insert if absent, expire, release.

A ledger has ``fid, event_ts_us, token``; requests add ``request_ts_us``. Tokens are
structs ``worker, process, ts_us``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WON, WON_RETRY, TAKEN, TOO_OLD, BAD_ID = "WON", "WON_RETRY", "TAKEN", "TOO_OLD", "BAD_ID"


def token(worker: Column, process: Column, ts_us: Column) -> Column:
    return F.struct(worker.cast("string").alias("worker"), process.cast("bigint").alias("process"), ts_us.cast("bigint").alias("ts_us"))


def lookup(ids: DataFrame, ledger: DataFrame, out: str = "claimed") -> DataFrame:
    """``ids`` with a flag: is the id in the ledger."""
    known = ledger.select("fid", F.lit(True).alias(out)).distinct()
    return ids.join(known, "fid", "left").withColumn(out, F.coalesce(out, F.lit(False)))


def resolve_batch(requests: DataFrame) -> DataFrame:
    """The winning token of each id in a batch: earliest request, then least token.

    ``min_by`` combines before the exchange, so an id with very many requests is one row a task.
    """
    order = F.struct("request_ts_us", "token")
    return requests.groupBy("fid").agg(F.min(order).alias("_w"), F.min("event_ts_us").alias("event_ts_us")).select("fid", "event_ts_us", F.col("_w.token").alias("token"), F.col("_w.request_ts_us").alias("request_ts_us"))


def decide(rows: DataFrame, tokens: bool = True) -> DataFrame:
    """``verdict`` of rows whose ``_state`` is null, which compete by id; others keep their state.

    One ordered pass over each id's rows: the first competitor is the one WON, whatever
    its ties; others with its token repeat its request, the rest lose. Rows without an id
    are spread, so that they are no group.
    """
    spread = F.when(F.col("fid").isNull(), F.pmod(F.xxhash64("request_ts_us", "token"), F.lit(1024)))
    w = Window.partitionBy("fid", "_spread").orderBy("_settled", "request_ts_us", "token")
    rows = rows.withColumn("_spread", spread).withColumn("_settled", F.col("_state").isNotNull())
    rows = rows.withColumn("_rank", F.row_number().over(w)).withColumn("_best", F.first("token").over(w))
    again = F.lit(WON_RETRY) if tokens else F.lit(TAKEN)
    verdict = F.coalesce("_state", F.when(F.col("_rank") == 1, WON).when(F.col("token") == F.col("_best"), again).otherwise(TAKEN))
    return rows.withColumn("verdict", verdict).drop("_state", "_spread", "_settled", "_rank", "_best")


def claim(requests: DataFrame, ledger: DataFrame | None = None, floor_us: Column | int | None = None, tokens: bool = True) -> DataFrame:
    """Every request with its ``verdict``.

    Too old first; then the ledger decides (same token: a repeated request of the
    winner); then the batch itself, in which exactly one request of an id is WON.
    Without ``tokens`` a repeated request loses. Ledger and batch share one exchange by id.
    A caller that needs winners only, of ids with very many requests, uses ``resolve_batch``.
    """
    rows = requests
    old = F.lit(False) if floor_us is None else F.col("event_ts_us") < (F.lit(floor_us) if isinstance(floor_us, int) else floor_us)
    state = F.when(F.col("fid").isNull(), BAD_ID).when(old, TOO_OLD)
    if ledger is not None:
        rows = rows.join(ledger.select("fid", F.col("token").alias("_held"), F.lit(True).alias("_there")), "fid", "left")
        state = F.coalesce(state, held_state(tokens))
    return decide(rows.withColumn("_state", state).drop("_held", "_there"), tokens)


def held_state(tokens: bool = True) -> Column:
    """State of a row that was joined to the ledger's ``_held`` token and ``_there`` flag."""
    mine = (F.col("_held").isNotNull() & (F.col("_held") == F.col("token"))) if tokens else F.lit(False)
    return F.when(F.col("_there") & mine, WON_RETRY).when(F.col("_there"), TAKEN)


def new_entries(verdicts: DataFrame) -> DataFrame:
    """Ledger entries of the winners."""
    return verdicts.where(F.col("verdict") == WON).select("fid", "event_ts_us", "token")


def release(ledger: DataFrame, lost: DataFrame) -> DataFrame:
    """The ledger without the ids of ``lost``: they may be claimed again."""
    return ledger.join(lost.select("fid").distinct(), "fid", "left_anti")


def clear_committed(ledger: DataFrame, output: DataFrame) -> DataFrame:
    """Tokens of ids that are in the output become null; the ids stay."""
    done = output.select("fid", F.lit(True).alias("_done")).distinct()
    return ledger.join(done, "fid", "left").withColumn("token", F.when(F.col("_done").isNull(), F.col("token"))).drop("_done")


def advance_floor(old: Column, now_us: Column | int, retention_us: int) -> Column:
    """A floor never goes back, whoever is in charge."""
    now = F.lit(now_us) if isinstance(now_us, int) else now_us
    return F.greatest(old, now - retention_us)


def expire(ledger: DataFrame, floor_us: Column | int) -> DataFrame:
    """Keep what a request could still name: the same comparison that makes a request too old."""
    return ledger.where(F.col("event_ts_us") >= (F.lit(floor_us) if isinstance(floor_us, int) else floor_us))


def entry_bytes(mode: str) -> Column:
    """Bytes of one entry: the id and token only, or with the whole event (``payload``)."""
    ids = F.octet_length("fid") + 40
    return ids if mode == "ids" else ids + F.octet_length("payload")
