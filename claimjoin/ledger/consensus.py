"""Deterministic models of the replicated ledger: quorum cost, availability, replay, mastership."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..hashing import stable_hash

Replica = tuple[str, str, str, int]
#: replica, site, region, round trip from the master in ms: 2 + 2 + 1 over three regions
FIVE: list[Replica] = [("R1", "S1", "east", 0), ("R2", "S2", "east", 5), ("R3", "S3", "west", 100), ("R4", "S4", "west", 95), ("R5", "S5", "central", 50)]


def topology(spark: SparkSession, replicas: list[Replica] = FIVE) -> DataFrame:
    return spark.createDataFrame(replicas, "replica string, site string, region string, rtt_ms int")


def commit_latency(rtts: Column, quorum: int) -> Column:
    """The quorum-th least round trip (the master's own is 0); null if too few answer."""
    return F.try_element_at(F.array_sort(F.filter(rtts, lambda x: x.isNotNull())), F.lit(quorum))


def serial_throughput(rtt_ms: Column) -> Column:
    """Unbatched transactions a second of one shard."""
    return F.lit(1000.0) / rtt_ms


def outage_sets(spark: SparkSession, replicas: list[Replica] = FIVE, most: int = 2) -> DataFrame:
    """All outages of up to ``most`` sites and of every region: ``outage, kind, replica`` down (null for none)."""
    rows: list[tuple[str, str, str | None]] = [("none", "site", None)]
    sites = sorted({r[1] for r in replicas})
    for k in range(1, most + 1):
        rows += [("+".join(c), "site", r[0]) for c in combinations(sites, k) for r in replicas if r[1] in c]
    rows += [(g, "region", r[0]) for g in sorted({r[2] for r in replicas}) for r in replicas if r[2] == g]
    return spark.createDataFrame(rows, "outage string, kind string, replica string")


def under_outages(replicas: DataFrame, outages: DataFrame, quorum: int) -> DataFrame:
    """For each outage: replicas alive, whether a quorum is, regions alive, commit latency."""
    sets = outages.groupBy("outage", "kind").agg(F.collect_set("replica").alias("down"))
    alive = sets.crossJoin(F.broadcast(replicas)).where(~F.array_contains("down", F.col("replica")))
    by = alive.groupBy("outage", "kind").agg(F.count("*").alias("alive"), F.countDistinct("region").alias("regions"), F.collect_list("rtt_ms").alias("rtts"))
    return by.select("outage", "kind", "alive", "regions", (F.col("alive") >= quorum).alias("available"), commit_latency(F.col("rtts"), quorum).alias("commit_ms"))


def tolerated(n_replicas: int) -> int:
    return (n_replicas - 1) // 2


def quorum_spans(replicas: list[Replica], quorum: int) -> int:
    """The least number of regions in any quorum."""
    return min(len({r[2] for r in c}) for c in combinations(replicas, quorum))


def replay(log: DataFrame, upto: int | None = None) -> DataFrame:
    """Ledger after the first commands of a log ``seq, op, fid, token``: ``fid, token``.

    Commands are grouped by deletions before them; the first insertion of the last group holds.
    """
    rows = log if upto is None else log.where(F.col("seq") <= upto)
    last = rows.groupBy("fid").agg(F.coalesce(F.max(F.when(F.col("op") == "DELETE", F.col("seq"))), F.lit(-1)).alias("_cut"))
    alive = rows.where("op = 'INSERT'").join(last, "fid").where("seq > _cut")
    return alive.groupBy("fid").agg(F.min_by("token", "seq").alias("token"))


def digest(state: DataFrame) -> DataFrame:
    """Order-free fingerprint of a state: rows and the sum of row hashes (modulo 2**31)."""
    h = stable_hash("state", "fid", "token") % (1 << 31)
    return state.agg(F.count("*").alias("keys"), F.coalesce(F.sum(h), F.lit(0)).alias("digest"))


def masters(changes: list[tuple[int, list[str]]], quorum: int) -> list[tuple[int, str | None, int]]:
    """Master and term at each change of the set of live replicas (few by nature).

    A live master stays; else the least live replica takes over with a new term; without a quorum there is none.
    """
    out: list[tuple[int, str | None, int]] = []
    master, term = None, 0
    for at, alive in sorted(changes):
        if len(alive) < quorum:
            master = None
        elif master not in alive:
            master, term = min(alive), term + 1
        out.append((at, master, term))
    return out


def stale(commands: DataFrame, terms: DataFrame) -> DataFrame:
    """Commands ``seq, at_us, term`` of a master whose term had ended: replicas drop them.

    ``terms``: ``from_us, term``, one row an election, which fold into one expression.
    """
    known = sorted((r["from_us"], r["term"]) for r in terms.select("from_us", "term").collect())  # one row an election
    current = F.lit(None).cast("int")
    for start, term in known:
        current = F.when(F.col("at_us") >= start, F.lit(term)).otherwise(current)
    return commands.withColumn("current", current).where("term < current")


def least_fatal(spark: SparkSession, placement: list[str], quorum: int) -> DataFrame:
    """``kind, tolerated`` of a placement (the region of every replica): over all subsets of replicas, and
    over all subsets of regions, the greatest number whose loss always leaves a quorum.

    Subsets are numbers, so there are 2 to the replicas of them, all on the executors.
    """
    out = None
    regions = sorted(set(placement))
    for kind, units in (("replica", [[k] for k in range(len(placement))]), ("region", [[k for k, r in enumerate(placement) if r == g] for g in regions])):
        masks = spark.range(1 << len(units)).withColumnRenamed("id", "mask")
        bit = lambda k: F.shiftright("mask", k).bitwiseAND(F.lit(1))
        down = sum((bit(k) * len(u) for k, u in enumerate(units)), F.lit(0))
        lost = masks.select(F.bit_count("mask").alias("units"), (F.lit(len(placement)) - down >= quorum).alias("alive"))
        one = lost.agg((F.min(F.when(~F.col("alive"), F.col("units"))) - 1).cast("int").alias("tolerated")).select(F.lit(kind).alias("kind"), "tolerated")
        out = one if out is None else out.unionByName(one)
    return out
