"""Deterministic workloads derived from the given tables (microsecond times)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .hashing import stable_hash
from .io.catalog import micros, table
from .spec import MICROS, StreamSpec

W1 = StreamSpec(f_arrival="arr_a_us", p_arrival="p_arrival_us")
W2 = StreamSpec()


def w1_primary(spark: SparkSession, d: str) -> DataFrame:
    """Views: late in a tenth of cases by up to two days, else by up to a minute."""
    rows = table(spark, d, "events").where("event_type = 'view'").withColumn("_h", stable_hash("pd", "event_id"))
    late = F.when(F.col("_h") % 10 == 0, F.expr("(_h div 10) % 172800")).otherwise(F.expr("(_h div 10) % 60"))
    return rows.select(F.col("event_id").alias("pid"), "user_id", micros("ts").alias("p_ts_us"), (micros("ts") + MICROS * late).alias("p_arrival_us"), "value", "props")


def latest_before(spark: SparkSession, d: str, foreign: str, primary: str) -> DataFrame:
    """Events of one kind with the id of the user's latest event of another kind (as-of join).

    One exchange by user: both kinds in one ordered window, the last primary id carried on.
    """
    rows = table(spark, d, "events").where(F.col("event_type").isin(foreign, primary))
    kind = (F.col("event_type") == foreign).cast("int")
    w = Window.partitionBy("user_id").orderBy("ts", kind, "event_id").rowsBetween(Window.unboundedPreceding, 0)
    carried = rows.withColumn("ref", F.last(F.when(F.col("event_type") == primary, F.col("event_id")), ignorenulls=True).over(w))
    return carried.where(F.col("event_type") == foreign)


def w1_foreign(spark: SparkSession, d: str) -> DataFrame:
    """Clicks with the reference to the user's latest view; arrivals at sites A and B."""
    rows = latest_before(spark, d, "click", "view").withColumn("f_ts_us", micros("ts"))
    arrive = lambda s: (F.col("f_ts_us") + 1000 * (stable_hash(s, "event_id") % 10000)).alias(f"arr_{s.lower()}_us")
    return rows.select(F.col("event_id").alias("fid"), "ref", "user_id", "f_ts_us", arrive("A"), arrive("B"), "value", "props")


def w1_matched(spark: SparkSession, d: str) -> DataFrame:
    """Clicks that have a primary, with its arrival: ``fid, ref, f_ts_us, arr_a_us, arr_b_us, p_arrival_us``."""
    f = w1_foreign(spark, d).where("ref is not null").select("fid", "ref", "user_id", "f_ts_us", "arr_a_us", "arr_b_us")
    return f.join(w1_primary(spark, d).select(F.col("pid").alias("ref"), "p_arrival_us"), "ref")


def w2_primary(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders")
    return o.select(F.col("o_orderkey").alias("pid"), micros("o_orderdate").alias("p_ts_us"), "o_custkey", "o_orderstatus", "o_totalprice", "o_orderpriority")


def w2_foreign(spark: SparkSession, d: str) -> DataFrame:
    x = table(spark, d, "lineitem")
    fid = F.concat_ws("-", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.date_format("l_shipdate", "yyyyMMdd"))
    return x.select(fid.alias("fid"), F.col("l_orderkey").alias("ref"), micros("l_shipdate").alias("f_ts_us"), "l_partkey", "l_suppkey", "l_linenumber", "l_quantity")


def w2d_requests(spark: SparkSession, d: str) -> DataFrame:
    """Claims of ``(order, line)`` by supplier and part: many ids are delivered more than once."""
    x = table(spark, d, "lineitem")
    at = micros("l_shipdate")
    token = F.struct(F.concat(F.lit("w"), F.col("l_suppkey").cast("string")).alias("worker"), F.col("l_partkey").cast("bigint").alias("process"), at.alias("ts_us"))
    return x.select(F.concat_ws("-", "l_orderkey", "l_linenumber").alias("fid"), at.alias("event_ts_us"), at.alias("request_ts_us"), token.alias("token"))


def w11_requests(spark: SparkSession, d: str) -> DataFrame:
    """Claims on a compressed clock, 400 a second, on four shards."""
    e = table(spark, d, "events")
    return e.select(F.col("event_id").alias("fid"), (F.col("event_id") * 2500).alias("arrival_us"), (stable_hash("s", "event_id") % 4).alias("shard"))


def w17_log(spark: SparkSession, d: str) -> DataFrame:
    """Views as logs of 8 servers with 3 processes each: ``server, process, ts_us, pid, len``, in write order."""
    e = table(spark, d, "events").where("event_type = 'view'")
    return e.select((F.col("user_id") % 8).alias("server"), (F.col("user_id") % 3).alias("process"), micros("ts").alias("ts_us"), F.col("event_id").alias("pid"), (F.length("props") + 40).cast("bigint").alias("len"))
