"""Two or more sites that read every foreign event; the ledger decides between them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..feeder.retry import first_success
from ..spec import RetryPolicy

PAIR = RetryPolicy()


def race(matched: DataFrame, arrivals: dict[str, str], ready: str, cost_us: int, policy: RetryPolicy = PAIR, prechecked: bool = True) -> DataFrame:
    """Winner and redundant work of each event: ``fid, winner, ready_us, tries by site, n_redundant, n_skipped``.

    A site's attempt is the first one after the primary's arrival. The winner has the
    least attempt (ties: site name). With the pre-check, another site's work is
    redundant only if it starts before the winner is done.
    """
    rows = matched
    for site, col in sorted(arrivals.items()):
        rows = rows.withColumn(f"try_{site}", first_success(F.col(col), F.col(ready), policy))
    tries = {s: F.col(f"try_{s}") for s in sorted(arrivals)}
    best = F.array_min(F.array(*[F.struct(t.alias("at"), F.lit(s).alias("site")) for s, t in tries.items()]))
    rows = rows.withColumn("_best", best).withColumn("winner", F.col("_best.site")).withColumn("ready_us", F.col("_best.at") + cost_us)
    lost = sum(((F.col("winner") != s) & (t < F.col("ready_us") if prechecked else F.lit(True))).cast("int") for s, t in tries.items())
    return rows.withColumn("n_redundant", lost).withColumn("n_skipped", F.lit(len(tries) - 1) - F.col("n_redundant")).drop("_best")


def with_outage(foreign: DataFrame, arrival: str, start_us: int, end_us: int, rate_us: int, out: str, feeder: list[str], order: str = "fid") -> DataFrame:
    """Arrivals at a site that is down in ``[start, end)``: its backlog is read from ``end`` on, one event
    every ``rate_us`` by each feeder, and later arrivals queue behind it (running maximum)."""
    base = F.when((F.col(arrival) >= start_us) & (F.col(arrival) < end_us), F.lit(end_us)).otherwise(F.col(arrival))
    rows = foreign.withColumn("_base", base)
    # before the outage the site keeps up; from its start on, one queue in log order
    w = Window.partitionBy(*feeder, F.col("_base") >= end_us).orderBy(arrival, order)
    rows = rows.withColumn("_i", (F.row_number().over(w) - 1).cast("long"))
    top = F.max(F.col("_base") - F.col("_i") * rate_us).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn(out, F.when(F.col("_base") >= end_us, top + F.col("_i") * rate_us).otherwise(F.col(arrival))).drop("_base", "_i")


def catch_up(backlog: DataFrame, done_elsewhere: str, skip_us: int, cost_us: int, prechecked: bool) -> DataFrame:
    """Time to clear a backlog: events another site has claimed cost a skip with the pre-check, else a join."""
    service = F.when(F.col(done_elsewhere) & F.lit(prechecked), skip_us).otherwise(cost_us)
    return backlog.agg(F.count("*").alias("backlog"), F.coalesce(F.sum(F.col(done_elsewhere).cast("long")), F.lit(0)).alias("claimed"), F.coalesce(F.sum(service.cast("long")), F.lit(0)).alias("drain_us"))


def drain(backlog: DataFrame, done_elsewhere: str, feeder: list[str], order: list[str], skip_us: int, cost_us: int, prechecked: bool) -> DataFrame:
    """When each event of a backlog is done, counted from the start of the catch-up: ``service_us, finish_us``.

    Every feeder works its own backlog off in order; what another site has claimed is
    skipped with the pre-check and joined again without. A running sum, no simulation.
    """
    service = F.when(F.col(done_elsewhere) & F.lit(prechecked), skip_us).otherwise(cost_us).cast("long")
    w = Window.partitionBy(*feeder).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return backlog.withColumn("service_us", service).withColumn("finish_us", F.sum(service).over(w))


def backlog_over_time(drained: DataFrame, step_us: int) -> DataFrame:
    """``step, done, remaining`` for every step of time in which something was done.

    Events are aggregated to one row a step before the series is ordered.
    """
    step = F.floor((F.col("finish_us") - 1) / step_us).cast("long")
    by = drained.groupBy(step.alias("step")).agg(F.count("*").alias("done"))
    later = Window.orderBy("step").rowsBetween(1, Window.unboundedFollowing)
    return by.select("step", "done", F.coalesce(F.sum("done").over(later), F.lit(0)).alias("remaining"))


def catch_up_bound(drained: DataFrame) -> DataFrame:
    """Events, total work and the time of the slowest feeder: no schedule of the same feeders is done before
    the work over the number of feeders, and this one is done at ``finish_us``."""
    by = drained.groupBy("feeder").agg(F.max("finish_us").alias("f"), F.sum("service_us").alias("s"), F.count("*").alias("n"))
    return by.agg(F.sum("n").alias("backlog"), F.sum("s").alias("work_us"), F.max("f").alias("finish_us"), F.ceil(F.sum("s") / F.count("*")).alias("least_us"))


def fresh_start(foreign: DataFrame, arrival: str, from_us: int) -> DataFrame:
    """A site that lost its state starts now; the other site has what came before."""
    return foreign.where(F.col(arrival) >= from_us)


def nearest(rows: DataFrame, distances: DataFrame, down: list[str]) -> DataFrame:
    """``rows`` (with ``at``) and the nearest healthy site; ``distances``: ``at, site, ms``, a tiny table."""
    healthy = distances.where(~F.col("site").isin(down)) if down else distances
    best = healthy.groupBy("at").agg(F.min(F.struct("ms", "site")).alias("b")).select("at", F.col("b.site").alias("site"), F.col("b.ms").alias("ms"))
    return rows.join(F.broadcast(best), "at", "left")


def share(joined: DataFrame, site: str, at_us: str, step_us: int) -> DataFrame:
    """Joined events of every site in each step of time."""
    return joined.groupBy(F.floor(F.col(at_us) / step_us).cast("long").alias("step"), F.col(site).alias("site")).agg(F.count("*").alias("n"))
