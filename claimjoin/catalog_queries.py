"""Registered queries of methods, variants, baselines and measures, each with its SQL.

Every query runs over whole tables. The SQL is written for DuckDB on the same files.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import audit, baselines, fixtures, ids, measures, user_queries
from .feeder import files, retry, throttle
from .hashing import assign, ring, stable_hash
from .io.catalog import micros, table
from .ledger import claims, consensus, groupcommit, shards
from .ledger.store import sizes_over_time
from .lookup import cache, sparse, tiered
from .pairing import hooks, join, losses, multi, sites
from .spec import DAY_US, MICROS, JoinConfig, RetryPolicy, StreamSpec

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = dict(user_queries.QUERIES)
ORACLES: dict[str, str] = dict(user_queries.ORACLES)


def query(name: str, sql: str | None = None):
    def add(fn: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return add


# ---------------------------------------------------------------- shared SQL

DAY0 = 1_704_067_200 * MICROS  # 2024-01-01
OUTAGE = (DAY0 + 14 * DAY_US, DAY0 + 16 * DAY_US)
SWITCH = DAY0 + 14 * DAY_US
SCHEDULE: shards.Schedule = (shards.Interval(-(1 << 62), SWITCH, 4), shards.Interval(SWITCH, None, 12))
BACKOFF = RetryPolicy(base=1.0, factor=2.0, max_tries=21)
CONSTANT = RetryPolicy(base=30.0, factor=1.0, max_tries=41, orphan_age=3600.0)
COST = 200_000


def h(salt: str | None, *xs: str) -> str:
    parts = [*([f"'{salt}'"] if salt is not None else []), *xs]
    text = ", ':', ".join(parts)
    return f"CAST('0x' || substr(md5(concat({text})), 1, 15) AS BIGINT)"


def offsets_sql(policy: RetryPolicy, name: str = "off") -> str:
    return f"{name}(o) AS (VALUES {', '.join(f'(CAST({o} AS BIGINT))' for o in policy.offsets_us())})"


W1P = f"""w1p AS (SELECT event_id AS pid, user_id, epoch_us(ts) AS p_ts_us, value, props,
  epoch_us(ts) + {MICROS} * (CASE WHEN hp % 10 = 0 THEN (hp // 10) % 172800 ELSE (hp // 10) % 60 END) AS p_arrival_us
  FROM (SELECT *, {h('pd', 'event_id')} AS hp FROM events WHERE event_type = 'view'))"""
W1F = f"""w1r AS (SELECT c.event_id AS cid, arg_max(v.event_id, (v.ts, v.event_id)) AS ref FROM events c JOIN events v
  ON c.user_id = v.user_id AND v.ts <= c.ts WHERE c.event_type = 'click' AND v.event_type = 'view' GROUP BY 1),
w1f AS (SELECT event_id AS fid, r.ref, user_id, epoch_us(ts) AS f_ts_us, value, props,
  epoch_us(ts) + 1000 * ({h('A', 'event_id')} % 10000) AS arr_a_us, epoch_us(ts) + 1000 * ({h('B', 'event_id')} % 10000) AS arr_b_us
  FROM events LEFT JOIN w1r r ON r.cid = event_id WHERE event_type = 'click')"""
W1M = f"{W1P}, {W1F}, w1m AS (SELECT f.fid, f.ref, f.user_id, f.f_ts_us, f.arr_a_us, f.arr_b_us, p.p_arrival_us FROM w1f f JOIN w1p p ON f.ref = p.pid)"
RACE = f"""{W1M}, {offsets_sql(BACKOFF)},
wt AS (SELECT fid, ref, user_id, f_ts_us, arr_a_us, arr_b_us, p_arrival_us,
  min(arr_a_us + o) FILTER (WHERE arr_a_us + o >= p_arrival_us) AS ta, min(arr_b_us + o) FILTER (WHERE arr_b_us + o >= p_arrival_us) AS tb,
  count(*) FILTER (WHERE arr_a_us + o < p_arrival_us) AS na FROM w1m, off GROUP BY ALL),
wr AS (SELECT *, CASE WHEN ta <= tb THEN 'A' ELSE 'B' END AS winner, least(ta, tb) + {COST} AS ready_us,
  CASE WHEN greatest(ta, tb) < least(ta, tb) + {COST} THEN 1 ELSE 0 END AS n_redundant FROM wt)"""
W2D = """rq AS (SELECT concat(l_orderkey, '-', l_linenumber) AS fid, epoch_us(l_shipdate) AS at_us, concat('w', l_suppkey) AS worker, l_partkey AS process FROM lineitem),
rk AS (SELECT *, row_number() OVER (PARTITION BY fid ORDER BY at_us, worker, process) AS rn FROM rq)"""
W17 = """lg AS (SELECT user_id % 8 AS server, user_id % 3 AS process, epoch_us(ts) AS ts_us, event_id AS pid, length(props) + 40 AS len FROM events WHERE event_type = 'view'),
lo AS (SELECT *, sum(len) OVER (PARTITION BY server, process ORDER BY ts_us, pid ROWS UNBOUNDED PRECEDING) - len AS off FROM lg)"""


def with_race(spark: SparkSession, d: str, prechecked: bool = True) -> DataFrame:
    return sites.race(fixtures.w1_matched(spark, d), {"A": "arr_a_us", "B": "arr_b_us"}, "p_arrival_us", COST, BACKOFF, prechecked)


def n(df: DataFrame, *aggs) -> DataFrame:
    return df.agg(F.count("*").alias("n"), *aggs)


def day(col: str):
    return F.floor((F.col(col) - DAY0) / DAY_US).cast("long")


def day_sql(col: str) -> str:
    return f"CAST(floor(({col} - {DAY0}) / {DAY_US}) AS BIGINT)"


# ---------------------------------------------------------------- core join


@query("j1_join_w1", f"WITH {W1P}, {W1F} SELECT f.fid, f.ref, f.user_id, f.f_ts_us, p.p_ts_us AS primary_ts_us, p.props AS primary_props FROM w1f f JOIN w1p p ON f.ref = p.pid")
def _(spark, d):
    out = join.join_events(fixtures.w1_foreign(spark, d), fixtures.w1_primary(spark, d), fixtures.W1)
    return out.select("fid", "ref", "user_id", "f_ts_us", F.col("primary.p_ts_us").alias("primary_ts_us"), F.col("primary.props").alias("primary_props"))


@query("j1_join_w2", "SELECT concat(l_orderkey, '-', l_partkey, '-', l_suppkey, '-', l_linenumber, '-', strftime(l_shipdate, '%Y%m%d')) AS fid, o_custkey, o_orderstatus, o_orderpriority FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def _(spark, d):
    out = join.join_events(fixtures.w2_foreign(spark, d), fixtures.w2_primary(spark, d), fixtures.W2, hooks.Combine(prefix="p_"))
    return out.select("fid", F.col("p_o_custkey").alias("o_custkey"), F.col("p_o_orderstatus").alias("o_orderstatus"), F.col("p_o_orderpriority").alias("o_orderpriority"))


@query("j1_join_w1b", """SELECT c.event_id AS fid, arg_max(v.event_id, (v.ts, v.event_id)) AS ref FROM events c JOIN events v ON c.user_id = v.user_id AND v.ts <= c.ts
WHERE c.event_type = 'purchase' AND v.event_type = 'click' GROUP BY 1""")
def _(spark, d):
    return fixtures.latest_before(spark, d, "purchase", "click").where("ref is not null").select(F.col("event_id").alias("fid"), "ref")


@query("j1_join_w4", """SELECT a.conv_id, a.turn, u.text AS user_text FROM conversations a JOIN conversations u ON a.conv_id = u.conv_id AND u.turn = a.turn - 1
WHERE a.role = 'assistant' AND u.role = 'user'""")
def _(spark, d):
    c = table(spark, d, "conversations")
    key = lambda t: F.struct(F.col("conv_id"), t.alias("turn"))
    f = c.where("role = 'assistant'").select(key(F.col("turn")).alias("fid"), key(F.col("turn") - 1).alias("ref"), F.col("turn").alias("f_ts_us"))
    p = c.where("role = 'user'").select(key(F.col("turn")).alias("pid"), F.col("turn").alias("p_ts_us"), "text")
    out = join.join_events(f, p, StreamSpec())
    return out.select("fid.conv_id", "fid.turn", F.col("primary.text").alias("user_text"))


@query("j1_join_w5", "SELECT event_id AS fid, c_name, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def _(spark, d):
    f = table(spark, d, "events").select(F.col("event_id").alias("fid"), F.col("user_id").alias("ref"), F.lit(0).alias("f_ts_us"))
    p = table(spark, d, "customer").select(F.col("c_custkey").alias("pid"), F.lit(0).alias("p_ts_us"), "c_name", "c_mktsegment")
    return join.join_events(f, p, StreamSpec()).select("fid", "primary.c_name", "primary.c_mktsegment")


@query("j1_join_w7", """WITH k AS (SELECT count(*) AS n FROM embeddings), b AS (SELECT count(*) AS n FROM benchmark)
SELECT doc_id, e.label, len(e.embedding) AS dims, md5(m.text) AS item_md5 FROM documents, k, b JOIN embeddings e ON e.vec_id = doc_id % k.n JOIN benchmark m ON m.item_id = doc_id % b.n""")
def _(spark, d):
    docs, emb, items = table(spark, d, "documents").select("doc_id"), table(spark, d, "embeddings"), table(spark, d, "benchmark")
    k, b = emb.count(), items.count()
    f = docs.select(F.col("doc_id").alias("fid"), (F.col("doc_id") % k).alias("e_ref"), (F.col("doc_id") % b).alias("b_ref"))
    out = multi.join_all(f, [("e", emb, "e_ref", "vec_id"), ("m", items, "b_ref", "item_id")]).where("complete")
    return out.select(F.col("fid").alias("doc_id"), "e.label", F.size("e.embedding").alias("dims"), F.md5(F.col("m.text").cast("binary")).alias("item_md5"))


@query("j2_split", f"WITH {W1P}, {W1F} SELECT CASE WHEN p.pid IS NULL THEN 'orphan' ELSE 'joined' END AS kind, count(*) AS n FROM w1f f LEFT JOIN w1p p ON f.ref = p.pid GROUP BY 1")
def _(spark, d):
    yes, no = join.split_joinable(fixtures.w1_foreign(spark, d), fixtures.w1_primary(spark, d), fixtures.W1)
    return n(yes).select(F.lit("joined").alias("kind"), "n").unionByName(n(no).select(F.lit("orphan").alias("kind"), "n"))


MID = DAY0 + 15 * DAY_US


@query("j3_verdicts", f"""WITH {W1P}, {W1F},
led AS (SELECT f.fid FROM w1f f JOIN w1p p ON f.ref = p.pid WHERE f.f_ts_us < {MID} AND f.fid % 3 = 0)
SELECT f.fid, CASE WHEN l.fid IS NOT NULL THEN 'ALREADY' WHEN p.pid IS NULL THEN 'WAITING' WHEN f.f_ts_us < {MID - 3 * DAY_US} THEN 'TOO_OLD' ELSE 'WON' END AS verdict, p.props AS primary_props
FROM (SELECT * FROM w1f) f LEFT JOIN led l ON l.fid = f.fid LEFT JOIN w1p p ON p.pid = f.ref AND p.p_arrival_us <= {MID} AND l.fid IS NULL""")
def _(spark, d):
    f, p = fixtures.w1_foreign(spark, d), fixtures.w1_primary(spark, d)
    t = claims.token(F.lit("w1"), F.lit(1), F.col("f_ts_us"))
    known, _ = join.split_joinable(f, p, fixtures.W1)
    ledger = known.where((F.col("f_ts_us") < MID) & (F.col("fid") % 3 == 0)).select("fid", F.col("f_ts_us").alias("event_ts_us"), t.alias("token"))
    out = join.run_step(f, p, fixtures.W1, JoinConfig(), ledger, MID - 3 * DAY_US, MID).verdicts
    return out.select("fid", "verdict", F.col("primary.props").alias("primary_props"))


@query("j4_ready", f"WITH {W1M} SELECT fid, greatest(arr_a_us, p_arrival_us) AS join_us FROM w1m")
def _(spark, d):
    return join.join_when_ready(fixtures.w1_foreign(spark, d), fixtures.w1_primary(spark, d), fixtures.W1, "arr_a_us", "p_arrival_us").select("fid", "join_us")


@query("j5_lag", f"SELECT CAST(floor((epoch_us(l_shipdate) - epoch_us(o_orderdate)) / {30 * DAY_US}) AS BIGINT) AS lag_step, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(spark, d):
    return join.lag_profile(fixtures.w2_foreign(spark, d), fixtures.w2_primary(spark, d), fixtures.W2, 30 * DAY_US)


def _w3(spark, d):
    f = table(spark, d, "labels").select(F.col("doc_id").alias("fid"), F.col("doc_id").alias("ref"), F.lit(0).cast("long").alias("f_ts_us"), "quality", "toxic")
    p = table(spark, d, "documents").select(F.col("doc_id").alias("pid"), F.lit(0).cast("long").alias("p_ts_us"), "lang", "source")
    return f, p


@query("j7_hook_filter", "SELECT l.doc_id AS fid, d.lang, d.source FROM labels l JOIN documents d USING (doc_id) WHERE l.quality = 1")
def _(spark, d):
    f, p = _w3(spark, d)
    return join.join_events(f, p, StreamSpec(), hooks.Filter(F.col("quality") == 1)).select("fid", "primary.lang", "primary.source")


@query("j8_hook_skip", "SELECT CASE WHEN l.toxic = 1 THEN 'SKIPPED' ELSE 'WON' END AS verdict, count(*) AS n FROM labels l JOIN documents d USING (doc_id) WHERE l.quality = 1 OR l.toxic = 1 GROUP BY 1")
def _(spark, d):
    f, p = _w3(spark, d)
    hook = hooks.Chain([hooks.SkipIf(F.col("toxic") == 1), hooks.Filter((F.col("quality") == 1) | F.col("_skip"))])
    return join.run_step(f, p, StreamSpec(), JoinConfig(), hook=hook).verdicts.groupBy("verdict").agg(F.count("*").alias("n"))


@query("j11_star", "SELECT p_brand, count(*) AS n, CAST(sum(o_custkey) AS BIGINT) AS custkeys, CAST(sum(s_nationkey) AS BIGINT) AS nations FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
def _(spark, d):
    f = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    o, p, s = table(spark, d, "orders").select("o_orderkey", "o_custkey"), table(spark, d, "part").select("p_partkey", "p_brand"), table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    out = multi.join_all(f, [("o", o, "l_orderkey", "o_orderkey"), ("p", p, "l_partkey", "p_partkey"), ("s", s, "l_suppkey", "s_suppkey")]).where("complete")
    return out.groupBy("p.p_brand").agg(F.count("*").alias("n"), F.sum("o.o_custkey").alias("custkeys"), F.sum(F.col("s.s_nationkey").cast("long")).alias("nations"))


@query("j11_chain", "SELECT r_name, n_name, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def _(spark, d):
    f = table(spark, d, "lineitem").select("l_orderkey")
    o, c = table(spark, d, "orders").select("o_orderkey", "o_custkey"), table(spark, d, "customer").select("c_custkey", "c_nationkey")
    out = multi.join_all(f, [("o", o, "l_orderkey", "o_orderkey"), ("c", c, "o.o_custkey", "c_custkey"), ("na", table(spark, d, "nation"), "c.c_nationkey", "n_nationkey"), ("r", table(spark, d, "region"), "na.n_regionkey", "r_regionkey")]).where("complete")
    return out.groupBy("r.r_name", "na.n_name").agg(F.count("*").alias("n"))


@query("j12_fast_sweep", f"WITH {W1M} SELECT fid, CASE WHEN arr_a_us >= p_arrival_us THEN 'fast' ELSE 'sweep' END AS path FROM w1m")
def _(spark, d):
    m = fixtures.w1_matched(spark, d)
    return multi.fast_then_sweep(m.where("arr_a_us >= p_arrival_us").select("fid"), m.select("fid"))


# ---------------------------------------------------------------- identity


@query("e1_ids", """SELECT event_id, concat(user_id % 8, ':', lpad(CAST(user_id % 3 AS VARCHAR), 5, '0'), ':', lpad(CAST(epoch_us(ts) AS VARCHAR), 17, '0')) AS id, CAST(user_id % 8 AS VARCHAR) AS server, CAST(user_id % 3 AS INTEGER) AS process, epoch_us(ts) AS ts_us FROM events""")
def _(spark, d):
    e = table(spark, d, "events").select("event_id", ids.make_event_id((F.col("user_id") % 8), (F.col("user_id") % 3), micros("ts")).alias("id"))
    return e.withColumn("x", ids.parse_event_id("id")).select("event_id", "id", "x.server", "x.process", "x.ts_us")


@query("e3_monotone", """WITH o AS (SELECT event_id, user_id % 8 AS server, epoch_us(ts) // 3600000000 AS hr, row_number() OVER (PARTITION BY user_id % 8 ORDER BY event_id) AS rn FROM events)
SELECT event_id, max(hr - rn) OVER (PARTITION BY server ORDER BY event_id ROWS UNBOUNDED PRECEDING) + rn AS mono_ts FROM o""")
def _(spark, d):
    e = table(spark, d, "events").select("event_id", (F.col("user_id") % 8).alias("server"), F.floor(micros("ts") / 3_600_000_000).cast("long").alias("hr"))
    return ids.monotone_ts(e, ["server"], "hr", ["event_id"]).select("event_id", "mono_ts")


@query("e4_unique", "SELECT concat(l_orderkey, '-', l_linenumber) AS fid, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 1")
def _(spark, d):
    return ids.duplicate_ids(fixtures.w2d_requests(spark, d), "fid")


@query("e5_skew", f"""WITH s AS (SELECT event_id, epoch_us(ts) AS t, {h('k', 'event_id')} % 4001 - 2000 AS sk FROM events)
SELECT event_id, t + 1000 * greatest(-1500, least(1500, sk)) AS local_us, abs(sk) > 1500 AS clipped FROM s""")
def _(spark, d):
    sk = stable_hash("k", "event_id") % 4001 - 2000
    return table(spark, d, "events").select("event_id", ids.apply_skew(micros("ts"), 1000 * sk, 1_500_000).alias("local_us"), (F.abs(sk) > 1500).alias("clipped"))


@query("e6_disorder", f"""WITH a AS (SELECT user_id % 8 AS server, epoch_us(ts) AS t, epoch_us(ts) + 1000 * ({h('A', 'event_id')} % 10000) AS arr, event_id FROM events),
b AS (SELECT server, max(t) OVER (PARTITION BY server ORDER BY arr, event_id ROWS UNBOUNDED PRECEDING) - t AS back FROM a)
SELECT server, count(*) AS n, CAST(sum(CASE WHEN back > 0 THEN 1 ELSE 0 END) AS BIGINT) AS behind, max(back) AS max_back_us FROM b GROUP BY 1""")
def _(spark, d):
    e = table(spark, d, "events").select("event_id", (F.col("user_id") % 8).alias("server"), micros("ts").alias("t"), (micros("ts") + 1000 * (stable_hash("A", "event_id") % 10000)).alias("arr"))
    return ids.disorder(e, ["server"], "t", ["arr", "event_id"])


@query("e7_hash", f"SELECT event_id, {h(None, 'event_id')} AS plain, {h('s', 'event_id', 'user_id')} AS salted FROM events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", stable_hash(None, "event_id").alias("plain"), stable_hash("s", "event_id", "user_id").alias("salted"))


# ---------------------------------------------------------------- claim ledger


@query("cl1_lookup", "SELECT event_id AS fid, event_id % 3 = 0 AND event_type = 'click' AS claimed FROM events")
def _(spark, d):
    e = table(spark, d, "events").select(F.col("event_id").alias("fid"), "event_type")
    return claims.lookup(e, e.where("fid % 3 = 0 and event_type = 'click'")).select("fid", "claimed")


@query("cl2_claim_w2d", f"WITH {W2D} SELECT fid, at_us, worker, process, CASE WHEN rn = 1 THEN 'WON' ELSE 'TAKEN' END AS verdict FROM rk")
def _(spark, d):
    out = claims.claim(fixtures.w2d_requests(spark, d))
    return out.select("fid", F.col("request_ts_us").alias("at_us"), "token.worker", "token.process", "verdict")


@query("cl3_resolve", f"WITH {W2D} SELECT fid, worker, process, at_us FROM rk WHERE rn = 1")
def _(spark, d):
    return claims.resolve_batch(fixtures.w2d_requests(spark, d)).select("fid", "token.worker", "token.process", F.col("request_ts_us").alias("at_us"))


def _resent(spark, d):
    r = fixtures.w2d_requests(spark, d)
    return losses.claim_retries(r, "request_ts_us", 1_000_000, 2)


@query("cl6_tokens", f"WITH {W2D} SELECT verdict, count(*) AS n FROM (SELECT CASE WHEN rn > 1 THEN 'TAKEN' WHEN k = 0 THEN 'WON' ELSE 'WON_RETRY' END AS verdict FROM rk, range(2) t(k)) GROUP BY 1")
def _(spark, d):
    return claims.claim(_resent(spark, d)).groupBy("verdict").agg(F.count("*").alias("n"))


@query("cl7_no_tokens", f"WITH {W2D} SELECT verdict, count(*) AS n FROM (SELECT CASE WHEN rn > 1 THEN 'TAKEN' WHEN k = 0 THEN 'WON' ELSE 'TAKEN' END AS verdict FROM rk, range(2) t(k)) GROUP BY 1")
def _(spark, d):
    return claims.claim(_resent(spark, d), tokens=False).groupBy("verdict").agg(F.count("*").alias("n"))


def _event_ledger(spark, d):
    return table(spark, d, "events").select(F.col("event_id").alias("fid"), micros("ts").alias("event_ts_us"), claims.token(F.lit("w"), F.col("user_id"), micros("ts")).alias("token"))


@query("cl8_expire", f"SELECT event_id AS fid FROM events WHERE epoch_us(ts) >= {MID - 3 * DAY_US}")
def _(spark, d):
    return claims.expire(_event_ledger(spark, d), MID - 3 * DAY_US).select("fid")


@query("cl9_floor", f"SELECT event_id, max(epoch_us(ts) - {3 * DAY_US}) OVER (PARTITION BY event_id % 4 ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS floor_us FROM events")
def _(spark, d):
    w = Window.partitionBy(F.col("event_id") % 4).orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, d, "events").select("event_id", F.max(micros("ts") - 3 * DAY_US).over(w).alias("floor_us"))


@query("cl10_too_old", f"WITH {W2D} SELECT verdict, count(*) AS n FROM (SELECT CASE WHEN at_us < 883612800000000 THEN 'TOO_OLD' WHEN row_number() OVER (PARTITION BY fid, at_us >= 883612800000000 ORDER BY at_us, worker, process) = 1 THEN 'WON' ELSE 'TAKEN' END AS verdict FROM rq) GROUP BY 1")
def _(spark, d):
    return claims.claim(fixtures.w2d_requests(spark, d), floor_us=883_612_800 * MICROS).groupBy("verdict").agg(F.count("*").alias("n"))


@query("cl11_takeover", f"SELECT event_id % 4 AS shard, max(greatest(epoch_us(ts) - {3 * DAY_US}, {MID} - {3 * DAY_US})) AS floor_us FROM events GROUP BY 1")
def _(spark, d):
    e = table(spark, d, "events").select((F.col("event_id") % 4).alias("shard"), micros("ts").alias("clock"))
    return e.groupBy("shard").agg(F.max(claims.advance_floor(F.col("clock") - 3 * DAY_US, MID, 3 * DAY_US)).alias("floor_us"))


@query("cl12_clear", "SELECT event_id AS fid, CASE WHEN event_id % 5 <> 0 THEN 'w' END AS worker FROM events")
def _(spark, d):
    led = _event_ledger(spark, d)
    return claims.clear_committed(led, led.where("fid % 5 = 0")).select("fid", "token.worker")


@query("cl13_release", "SELECT event_id AS fid FROM events WHERE event_id % 7 <> 0")
def _(spark, d):
    led = _event_ledger(spark, d)
    return claims.release(led, led.where("fid % 7 = 0")).select("fid")


@query("cl14_size", f"""WITH c AS (SELECT {h('s', 'event_id')} % 4 AS shard, CAST(floor(epoch_us(ts) / 3600000000) + 1 AS BIGINT) AS s, CAST(floor((epoch_us(ts) + {3 * DAY_US}) / 3600000000) + 1 AS BIGINT) AS e FROM events),
x AS (SELECT shard, step, CAST(sum(d) AS BIGINT) AS d FROM (SELECT shard, s AS step, 1 AS d FROM c UNION ALL SELECT shard, e, -1 FROM c) GROUP BY 1, 2)
SELECT shard, step * 3600000000 AS at_us, CAST(sum(d) OVER (PARTITION BY shard ORDER BY step ROWS UNBOUNDED PRECEDING) AS BIGINT) AS entries FROM x""")
def _(spark, d):
    e = table(spark, d, "events").select((stable_hash("s", "event_id") % 4).alias("shard"), micros("ts").alias("event_ts_us"))
    return sizes_over_time(e, 3 * DAY_US, ["shard"], 3_600_000_000)


@query("cl15_bytes", "SELECT CAST(sum(length(CAST(event_id AS VARCHAR)) + 40) AS BIGINT) AS ids_bytes, CAST(sum(length(CAST(event_id AS VARCHAR)) + 40 + length(props)) AS BIGINT) AS full_bytes FROM events")
def _(spark, d):
    e = table(spark, d, "events").select(F.col("event_id").cast("string").alias("fid"), F.col("props").alias("payload"))
    return e.agg(F.sum(claims.entry_bytes("ids").cast("long")).alias("ids_bytes"), F.sum(claims.entry_bytes("full").cast("long")).alias("full_bytes"))


# ---------------------------------------------------------------- sharding


@query("s1_shards", f"SELECT {h('s', 'event_id')} % 4 AS shard, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    return shards.balance(table(spark, d, "events"), shards.shard_of("event_id", 4, "s"), "shard")


@query("s2_schedule", f"SELECT event_id, CASE WHEN epoch_us(ts) >= {SWITCH} THEN 1 ELSE 0 END AS epoch, {h('s', 'event_id')} % CASE WHEN epoch_us(ts) >= {SWITCH} THEN 12 ELSE 4 END AS shard FROM events")
def _(spark, d):
    epoch, shard = shards.shard_at("event_id", micros("ts"), SCHEDULE, "s")
    return table(spark, d, "events").select("event_id", epoch.alias("epoch"), shard.alias("shard"))


@query("s7_naive_resize", f"SELECT count(*) AS ids, CAST(sum(CASE WHEN {h(None, 'event_id')} % 10 <> {h(None, 'event_id')} % 12 THEN 1 ELSE 0 END) AS BIGINT) AS moved FROM events")
def _(spark, d):
    return shards.naive_resize(table(spark, d, "events"), "event_id", 10, 12)


@query("s8_balance", f"WITH c AS (SELECT {h('s', 'event_id')} % 12 AS part, count(*) AS n FROM events GROUP BY 1) SELECT count(*) AS parts, CAST(sum(n) AS BIGINT) AS rows, max(n) AS largest, round(max(n) * count(*) / sum(n), 4) AS to_mean FROM c")
def _(spark, d):
    return measures.balance(shards.balance(table(spark, d, "events"), shards.shard_of("event_id", 12, "s")))


@query("s9_converge", f"""WITH c AS (SELECT {h('s', 'event_id')} % CASE WHEN epoch_us(ts) >= {SWITCH} THEN 12 ELSE 4 END AS shard, epoch_us(ts) AS t FROM events),
p(at_us) AS (VALUES {', '.join(f'({DAY0 + k * DAY_US})' for k in (13, 14, 15, 17, 24))}) SELECT at_us, shard, count(*) AS entries FROM c, p WHERE t > at_us - {3 * DAY_US} AND t <= at_us GROUP BY 1, 2""")
def _(spark, d):
    _, shard = shards.shard_at("event_id", micros("ts"), SCHEDULE, "s")
    at = F.explode(F.array(*[F.lit(DAY0 + k * DAY_US) for k in (13, 14, 15, 17, 24)]))
    e = table(spark, d, "events").select(shard.alias("shard"), micros("ts").alias("t"), at.alias("at_us"))
    return e.where((F.col("t") > F.col("at_us") - 3 * DAY_US) & (F.col("t") <= F.col("at_us"))).groupBy("at_us", "shard").agg(F.count("*").alias("entries"))


def _ring_sql(nodes: list[str], vnodes: int = 16) -> tuple[str, str]:
    points = ring(nodes, vnodes)
    return ", ".join(f"({p}, '{x}')" for p, x in points), points[0][1]


NODES = [f"c{k}" for k in range(6)]


def _ring_of(sql_hash: str, nodes: list[str], name: str) -> str:
    values, first = _ring_sql(nodes)
    return f"coalesce((SELECT arg_min(node, position) FROM (VALUES {values}) AS {name}(position, node) WHERE position >= {sql_hash}), '{first}')"


@query("s11_ring", f"SELECT node, count(*) AS n FROM (SELECT {_ring_of('hh', NODES, 'r')} AS node FROM (SELECT {h(None, 'event_id')} AS hh FROM events)) GROUP BY 1")
def _(spark, d):
    return shards.balance(table(spark, d, "events"), assign(stable_hash(None, "event_id"), ring(NODES)), "node")


@query("s12_remap", f"""SELECT count(*) AS ids, CAST(sum(CASE WHEN hh % 5 <> hh % 6 THEN 1 ELSE 0 END) AS BIGINT) AS moved_modulo,
CAST(sum(CASE WHEN a <> b THEN 1 ELSE 0 END) AS BIGINT) AS moved_ring FROM (SELECT hh, {_ring_of('hh', NODES[:5], 'r')} AS a, {_ring_of('hh', NODES, 's')} AS b FROM (SELECT {h(None, 'event_id')} AS hh FROM events))""")
def _(spark, d):
    x = stable_hash(None, "event_id")
    e = table(spark, d, "events").select(x.alias("hh"))
    a, b = assign(F.col("hh"), ring(NODES[:5])), assign(F.col("hh"), ring(NODES))
    return e.agg(F.count("*").alias("ids"), F.sum((F.col("hh") % 5 != F.col("hh") % 6).cast("long")).alias("moved_modulo"), F.sum((a != b).cast("long")).alias("moved_ring"))


# ---------------------------------------------------------------- consensus and group commit


@query("c1_latency", "SELECT * FROM (VALUES (3, 50), (4, 95), (5, 100)) t(quorum, commit_ms)")
def _(spark, d):
    t = consensus.topology(spark).agg(F.collect_list("rtt_ms").alias("r"))
    return t.select(F.explode(F.array(*[F.struct(F.lit(q).alias("quorum"), consensus.commit_latency(F.col("r"), q).alias("commit_ms")) for q in (3, 4, 5)])).alias("x")).select("x.quorum", "x.commit_ms")


_TOPO = ", ".join(f"('{r}', '{s}', '{g}', {t})" for r, s, g, t in consensus.FIVE)


@query("c2_available", f"""WITH t(replica, site, region, rtt_ms) AS (VALUES {_TOPO}),
o AS (SELECT 'none' AS outage, 'site' AS kind, '' AS d1, '' AS d2 UNION ALL SELECT site, 'site', site, '' FROM t UNION ALL SELECT a.site || '+' || b.site, 'site', a.site, b.site FROM t a, t b WHERE a.site < b.site),
g AS (SELECT DISTINCT region FROM t),
alive AS (SELECT outage, kind, t.region, rtt_ms FROM o, t WHERE site <> d1 AND site <> d2 UNION ALL SELECT g.region, 'region', t.region, rtt_ms FROM g, t WHERE g.region <> t.region)
SELECT outage, kind, count(*) AS alive, count(DISTINCT region) AS regions, count(*) >= 3 AS available, CAST(list_sort(list(rtt_ms))[3] AS INTEGER) AS commit_ms FROM alive GROUP BY 1, 2""")
def _(spark, d):
    return consensus.under_outages(consensus.topology(spark), consensus.outage_sets(spark), 3)


PLACEMENTS = {"three": ["east", "west", "central"], "five": [r[2] for r in consensus.FIVE], "seven": ["east"] * 3 + ["west"] * 2 + ["central"] * 2, "lopsided": ["east"] * 3 + ["west"] * 2}


@query("c3_tolerates", " UNION ALL ".join(f"""SELECT '{name}' AS placement, 'replica' AS kind, CAST(min(CASE WHEN {len(p)} - bit_count(m) < {len(p) // 2 + 1} THEN bit_count(m) END) - 1 AS INTEGER) AS tolerated FROM range(1 << {len(p)}) r(m)
UNION ALL SELECT '{name}', 'region', CAST(min(CASE WHEN left_over < {len(p) // 2 + 1} THEN gone END) - 1 AS INTEGER) FROM (SELECT m, bit_count(m) AS gone, {len(p)} - ({' + '.join(f'((m >> {k}) & 1) * {p.count(g)}' for k, g in enumerate(sorted(set(p))))}) AS left_over FROM range(1 << {len(set(p))}) r(m))""" for name, p in PLACEMENTS.items()))
def _(spark, d):
    out = None
    for name, p in PLACEMENTS.items():
        one = consensus.least_fatal(spark, p, len(p) // 2 + 1).select(F.lit(name).alias("placement"), "kind", "tolerated")
        out = one if out is None else out.unionByName(one)
    return out


@query("c4_spans", f"""WITH t(replica, site, region, rtt_ms) AS (VALUES {_TOPO}), q AS (SELECT a.region AS x, b.region AS y, c.region AS z FROM t a, t b, t c WHERE a.replica < b.replica AND b.replica < c.replica)
SELECT 3 AS quorum, min(len(list_distinct([x, y, z]))) AS least_regions FROM q""")
def _(spark, d):
    return spark.createDataFrame([(3, consensus.quorum_spans(consensus.FIVE, 3))], "quorum int, least_regions long")


def _command_log(spark, d):
    r = fixtures.w2d_requests(spark, d).select("fid", F.concat_ws("/", "token.worker", "token.process").alias("token"), "request_ts_us")
    ins = r.select("fid", "token", F.lit("INSERT").alias("op"), (stable_hash("seq", "fid", "token", "request_ts_us")).alias("seq"))
    gone = r.where(stable_hash("del", "fid") % 20 == 0).select("fid", F.lit("").alias("token"), F.lit("DELETE").alias("op"), stable_hash("dseq", "fid").alias("seq")).distinct()
    return ins.unionByName(gone)


@query("c5_replay", f"""WITH {W2D}, ins AS (SELECT fid, concat(worker, '/', process) AS token, {h('seq', 'fid', "concat(worker, '/', process)", 'at_us')} AS seq FROM rq),
del AS (SELECT DISTINCT fid, {h('dseq', 'fid')} AS cut FROM rq WHERE {h('del', 'fid')} % 20 = 0)
SELECT i.fid, arg_min(token, seq) AS token FROM ins i LEFT JOIN del USING (fid) WHERE cut IS NULL OR seq > cut GROUP BY 1""")
def _(spark, d):
    return consensus.replay(_command_log(spark, d))


@query("c6_masters", "SELECT * FROM (VALUES (0, 'R1', 1), (10, 'R2', 2), (20, 'R2', 2), (30, NULL, 2), (40, 'R1', 3)) t(at_us, master, term)")
def _(spark, d):
    changes = [(0, ["R1", "R2", "R3", "R4", "R5"]), (10, ["R2", "R3", "R4", "R5"]), (20, ["R1", "R2", "R3"]), (30, ["R1", "R4"]), (40, ["R1", "R4", "R5"])]
    return spark.createDataFrame(consensus.masters(changes, 3), "at_us int, master string, term int")


@query("c7_ceiling", f"WITH t(replica, site, region, rtt_ms) AS (VALUES {_TOPO}) SELECT replica, 1000.0 / rtt_ms AS tx_per_s FROM t WHERE rtt_ms > 0")
def _(spark, d):
    return consensus.topology(spark).where("rtt_ms > 0").select("replica", consensus.serial_throughput(F.col("rtt_ms")).alias("tx_per_s"))


W11 = f"w11 AS (SELECT event_id AS fid, event_id * 2500 AS arrival_us, {h('s', 'event_id')} % 4 AS shard FROM events)"


@query("g1_slots", f"WITH {W11} SELECT shard, CAST(arrival_us // 100000 AS BIGINT) AS slot, count(*) AS n_requests, min(arrival_us) AS first_us FROM w11 GROUP BY 1, 2")
def _(spark, d):
    return groupcommit.by_slot(fixtures.w11_requests(spark, d), 100_000)


def commits_sql(commit_us: int, cap: int | None = None) -> str:
    """Batches one after the other: each starts when the last is done or the next request is there."""
    upto = "max(x.i) + 1" if cap is None else f"least(max(x.i) + 1, b.hi + {cap})"
    first = "max(CASE WHEN w.arrival_us <= f.t THEN i + 1 END)" if cap is None else f"least({cap}, max(CASE WHEN w.arrival_us <= f.t THEN i + 1 END))"
    return f"""{W11}, w AS (SELECT shard, arrival_us, row_number() OVER (PARTITION BY shard ORDER BY arrival_us) - 1 AS i, sum(arrival_us) OVER (PARTITION BY shard ORDER BY arrival_us ROWS UNBOUNDED PRECEDING) AS upto FROM w11),
f AS (SELECT shard, min(arrival_us) AS t FROM w GROUP BY 1),
b(shard, lo, hi, start_us) AS (SELECT f.shard, CAST(0 AS BIGINT), CAST({first} AS BIGINT), f.t FROM f JOIN w ON w.shard = f.shard GROUP BY f.shard, f.t
  UNION ALL SELECT b.shard, b.hi, CAST({upto} AS BIGINT), b.s FROM (SELECT b.shard, b.hi, greatest(b.start_us + {commit_us}, n.arrival_us) AS s FROM b JOIN w n ON n.shard = b.shard AND n.i = b.hi) b JOIN w x ON x.shard = b.shard AND x.i >= b.hi AND x.arrival_us <= b.s GROUP BY b.shard, b.hi, b.s)
SELECT b.shard, start_us, start_us + {commit_us} AS done_us, CAST(hi - lo AS INTEGER) AS n_requests, CAST((hi - lo) * (start_us + {commit_us}) - (y.upto - coalesce(z.upto, 0)) AS BIGINT) AS wait_us
FROM b JOIN w y ON y.shard = b.shard AND y.i = b.hi - 1 LEFT JOIN w z ON z.shard = b.shard AND z.i = b.lo - 1"""


@query("g2_exact", f"WITH RECURSIVE {commits_sql(100_000)}")
def _(spark, d):
    return groupcommit.exact(fixtures.w11_requests(spark, d), 100_000).select("shard", "start_us", "done_us", "n_requests", "wait_us")


@query("g3_capped", f"WITH RECURSIVE {commits_sql(100_000, 8)}")
def _(spark, d):
    return groupcommit.exact(fixtures.w11_requests(spark, d), 100_000, cap=8).select("shard", "start_us", "done_us", "n_requests", "wait_us")


@query("g4_serial", f"""WITH {W11}, o AS (SELECT *, row_number() OVER (PARTITION BY shard ORDER BY arrival_us, fid) - 1 AS i FROM w11)
SELECT fid, shard, arrival_us, max(arrival_us - i * 100000) OVER (PARTITION BY shard ORDER BY arrival_us, fid ROWS UNBOUNDED PRECEDING) + (i + 1) * 100000 AS done_us FROM o""")
def _(spark, d):
    return groupcommit.unbatched(fixtures.w11_requests(spark, d), 100_000).select("fid", "shard", "arrival_us", "done_us")


@query("g5_client", f"WITH {W11} SELECT shard, count(*) AS transactions, CAST(sum(c) AS BIGINT) AS requests FROM (SELECT shard, fid % 50 AS client, arrival_us // 100000 AS slot, count(*) AS c FROM w11 GROUP BY 1, 2, 3) GROUP BY 1")
def _(spark, d):
    return groupcommit.client_batched(fixtures.w11_requests(spark, d), 50, 100_000).groupBy("shard").agg(F.count("*").alias("transactions"), F.sum("n_requests").alias("requests"))


@query("g6_effect", f"""WITH {W11}, s AS (SELECT shard, arrival_us // 100000 AS slot, count(*) AS c FROM w11 GROUP BY 1, 2)
SELECT shard, CAST(sum(c) AS BIGINT) AS requests, count(*) AS transactions, max(c) AS largest, round(sum(c) / ((max(slot) - min(slot) + 1) * 0.1), 4) AS requests_per_s, round(count(*) / ((max(slot) - min(slot) + 1) * 0.1), 4) AS transactions_per_s, round(sum(c) / count(*), 4) AS mean_batch FROM s GROUP BY 1""")
def _(spark, d):
    return groupcommit.effect(groupcommit.by_slot(fixtures.w11_requests(spark, d), 100_000), 100_000)


# ---------------------------------------------------------------- sites


@query("o1_race", f"WITH {RACE} SELECT fid, winner, ready_us, n_redundant, 1 - n_redundant AS n_skipped FROM wr")
def _(spark, d):
    return with_race(spark, d).select("fid", "winner", "ready_us", "n_redundant", "n_skipped")


@query("o2_outage", f"""WITH {W1P}, {W1F}, b AS (SELECT fid, user_id % 8 AS feeder, arr_b_us, CASE WHEN arr_b_us >= {OUTAGE[0]} AND arr_b_us < {OUTAGE[1]} THEN {OUTAGE[1]} ELSE arr_b_us END AS base FROM w1f),
i AS (SELECT *, row_number() OVER w - 1 AS i FROM b WINDOW w AS (PARTITION BY feeder, base >= {OUTAGE[1]} ORDER BY arr_b_us, fid))
SELECT fid, CASE WHEN base >= {OUTAGE[1]} THEN max(base - i * 50000) OVER (PARTITION BY feeder, base >= {OUTAGE[1]} ORDER BY arr_b_us, fid ROWS UNBOUNDED PRECEDING) + i * 50000 ELSE arr_b_us END AS read_us FROM i""")
def _(spark, d):
    f = fixtures.w1_foreign(spark, d).withColumn("feeder", F.col("user_id") % 8)
    return sites.with_outage(f, "arr_b_us", *OUTAGE, 50_000, "read_us", ["feeder"]).select("fid", "read_us")


def _backlog(spark, d):
    """What site B finds when it is back: events that came while it was down; ``done`` if A has claimed them by then."""
    down = (F.col("arr_b_us") >= OUTAGE[0]) & (F.col("arr_b_us") < OUTAGE[1])
    return with_race(spark, d).where(down).withColumn("done", F.col("try_A") + COST <= OUTAGE[1]).withColumn("feeder", F.col("user_id") % 8)


BACKLOG = f"{RACE}, bl AS (SELECT fid, user_id % 8 AS feeder, arr_b_us, ta + {COST} <= {OUTAGE[1]} AS done FROM wr WHERE arr_b_us >= {OUTAGE[0]} AND arr_b_us < {OUTAGE[1]})"
DRAIN = f"{BACKLOG}, dr AS (SELECT pre AS prechecked, feeder, CASE WHEN done AND pre THEN 2000 ELSE {COST} END AS service_us, sum(CASE WHEN done AND pre THEN 2000 ELSE {COST} END) OVER (PARTITION BY pre, feeder ORDER BY arr_b_us, fid ROWS UNBOUNDED PRECEDING) AS finish_us FROM bl, (VALUES (true), (false)) v(pre))"


def _drained(spark, d, prechecked):
    return sites.drain(_backlog(spark, d), "done", ["feeder"], ["arr_b_us", "fid"], 2000, COST, prechecked).withColumn("prechecked", F.lit(prechecked))


@query("m7_backlog", f"WITH {DRAIN}, st AS (SELECT prechecked, CAST(floor((finish_us - 1) / 100000) AS BIGINT) AS step, count(*) AS done FROM dr GROUP BY 1, 2) SELECT prechecked, step, done, CAST(sum(done) OVER (PARTITION BY prechecked) - sum(done) OVER (PARTITION BY prechecked ORDER BY step) AS BIGINT) AS remaining FROM st")
def _(spark, d):
    one = lambda on: sites.backlog_over_time(_drained(spark, d, on), 100_000).withColumn("prechecked", F.lit(on))
    return one(True).unionByName(one(False))


@query("m24_bound", f"WITH {DRAIN}, pf AS (SELECT prechecked, feeder, max(finish_us) AS f, sum(service_us) AS s, count(*) AS c FROM dr GROUP BY 1, 2) SELECT prechecked, CAST(sum(c) AS BIGINT) AS backlog, CAST(sum(s) AS BIGINT) AS work_us, CAST(max(f) AS BIGINT) AS finish_us, CAST(ceil(sum(s) / count(*)) AS BIGINT) AS least_us FROM pf GROUP BY 1")
def _(spark, d):
    one = lambda on: sites.catch_up_bound(_drained(spark, d, on)).withColumn("prechecked", F.lit(on))
    return one(True).unionByName(one(False))


@query("o3_catchup", f"""WITH {BACKLOG}, b AS (SELECT done FROM bl)
SELECT pre AS prechecked, count(*) AS backlog, CAST(sum(CASE WHEN done THEN 1 ELSE 0 END) AS BIGINT) AS claimed, CAST(sum(CASE WHEN done AND pre THEN 2000 ELSE {COST} END) AS BIGINT) AS drain_us FROM b, (VALUES (true), (false)) v(pre) GROUP BY 1""")
def _(spark, d):
    b = _backlog(spark, d)
    one = lambda on: sites.catch_up(b, "done", 2000, COST, on).withColumn("prechecked", F.lit(on))
    return one(True).unionByName(one(False))


@query("o4_pace", f"""WITH {W11}, o AS (SELECT *, row_number() OVER (PARTITION BY shard ORDER BY arrival_us, fid) - 1 AS i FROM w11)
SELECT fid, max(arrival_us - i * 12500) OVER (PARTITION BY shard ORDER BY arrival_us, fid ROWS UNBOUNDED PRECEDING) + i * 12500 AS release_us FROM o""")
def _(spark, d):
    rows = fixtures.w11_requests(spark, d).withColumnRenamed("shard", "worker")
    return throttle.cap_outstanding(rows, 8, 100_000).select("fid", "release_us")


@query("o5_fresh", f"WITH {W1P}, {W1F} SELECT fid FROM w1f WHERE arr_b_us >= {OUTAGE[1]}")
def _(spark, d):
    return sites.fresh_start(fixtures.w1_foreign(spark, d), "arr_b_us", OUTAGE[1]).select("fid")


@query("o6_share", f"""WITH {RACE} SELECT {day_sql('f_ts_us')} AS step, CASE WHEN arr_b_us >= {OUTAGE[0]} AND arr_b_us < {OUTAGE[1]} THEN 'A' ELSE winner END AS site, count(*) AS n FROM wr GROUP BY 1, 2""")
def _(spark, d):
    down = (F.col("arr_b_us") >= OUTAGE[0]) & (F.col("arr_b_us") < OUTAGE[1])
    r = with_race(spark, d).withColumn("site", F.when(down, "A").otherwise(F.col("winner"))).withColumn("at_us", F.col("f_ts_us") - DAY0)
    return sites.share(r, "site", "at_us", DAY_US)


_DIST = [(0, "S1", 1), (0, "S2", 5), (0, "S3", 90), (1, "S1", 50), (1, "S2", 60), (1, "S3", 55), (2, "S1", 90), (2, "S2", 95), (2, "S3", 99)]
#: Sites down in each quarter of the events.
_DOWN = [[], ["S1"], ["S1", "S2"], ["S2"]]


@query("o8_nearest", f"""WITH d(place, site, ms) AS (VALUES {', '.join(map(str, _DIST))}), x(q, down) AS (VALUES {', '.join(f"({k}, '{y}')" for k, v in enumerate(_DOWN) for y in v)})
SELECT event_id, arg_min(site, ms) AS site, CAST(min(ms) AS INTEGER) AS ms FROM events JOIN d ON d.place = user_id % 3 LEFT JOIN x ON x.q = event_id % 4 AND x.down = d.site WHERE x.q IS NULL GROUP BY 1""")
def _(spark, d):
    dist = spark.createDataFrame(_DIST, "at int, site string, ms int")
    e = table(spark, d, "events").select("event_id", (F.col("user_id") % 3).cast("int").alias("at"))
    out = None
    for k, down in enumerate(_DOWN):
        one = sites.nearest(e.where(F.col("event_id") % 4 == k), dist, down).select("event_id", "site", "ms")
        out = one if out is None else out.unionByName(one)
    return out


# ---------------------------------------------------------------- feeder and workers


@query("f4_layout", f"WITH {W17}, f AS (SELECT *, CAST(floor(off / 1024) AS BIGINT) AS file_no FROM lo) SELECT server, process, pid, file_no, CAST(off - min(off) OVER (PARTITION BY server, process, file_no) AS BIGINT) AS \"offset\" FROM f")
def _(spark, d):
    return files.layout(fixtures.w17_log(spark, d), ["server", "process"], ["ts_us", "pid"], "len", 1024).select("server", "process", "pid", "file_no", "offset")


@query("f5_precheck", f"WITH {W1P}, {W1F} SELECT fid FROM w1f WHERE fid % 3 <> 0")
def _(spark, d):
    from .feeder.precheck import precheck

    f = fixtures.w1_foreign(spark, d)
    return precheck(f, f.where("fid % 3 = 0")).select("fid")


@query("f6_retry", f"WITH {RACE} SELECT fid, ta AS try_us, CAST(na AS INTEGER) AS n_tries FROM wr")
def _(spark, d):
    return retry.attempts(fixtures.w1_matched(spark, d), "arr_a_us", "p_arrival_us", BACKOFF).select("fid", "try_us", "n_tries")


@query("f8_constant", f"""WITH {W1M}, {offsets_sql(CONSTANT)} SELECT fid, min(arr_a_us + o) FILTER (WHERE arr_a_us + o >= p_arrival_us) AS try_us, CAST(count(*) FILTER (WHERE arr_a_us + o < p_arrival_us) AS INTEGER) AS n_tries FROM w1m, off GROUP BY fid, arr_a_us, p_arrival_us""")
def _(spark, d):
    return retry.attempts(fixtures.w1_matched(spark, d), "arr_a_us", "p_arrival_us", CONSTANT).select("fid", "try_us", "n_tries")


_GAP, _LAST = 30_000_000, CONSTANT.offsets_us()[-1]


@query("f9_orphans", f"""WITH {W1P}, {W1F}, a AS (SELECT f.fid, f.arr_a_us, f.f_ts_us, p.p_arrival_us, f.arr_a_us + {_LAST} AS last FROM w1f f LEFT JOIN w1p p ON f.ref = p.pid),
{offsets_sql(CONSTANT)}, t AS (SELECT a.fid, min(a.arr_a_us + o) FILTER (WHERE a.arr_a_us + o >= p_arrival_us) AS ok, any_value(last) AS last, any_value(f_ts_us) AS f_ts_us, any_value(p_arrival_us) AS pa FROM a, off GROUP BY 1),
g AS (SELECT *, last + greatest(0, CAST(ceil((f_ts_us + 3600000000 + 1 - last) / {_GAP}) AS BIGINT)) * {_GAP} AS up FROM t)
SELECT fid, CASE WHEN ok IS NOT NULL OR pa <= up THEN 'JOINED' ELSE 'ORPHAN' END AS status FROM g""")
def _(spark, d):
    f = fixtures.w1_foreign(spark, d)
    p = fixtures.w1_primary(spark, d).select(F.col("pid").alias("ref"), "p_arrival_us")
    return retry.outcome(f.join(p, "ref", "left"), "arr_a_us", "p_arrival_us", "f_ts_us", CONSTANT).select("fid", "status")


@query("f11_worker", f"WITH {RACE} SELECT {h('worker', 'fid', 'na')} % 8 AS worker, count(*) AS n FROM wr GROUP BY 1")
def _(spark, d):
    r = retry.attempts(fixtures.w1_matched(spark, d), "arr_a_us", "p_arrival_us", BACKOFF)
    return r.groupBy(retry.worker_of("fid", F.col("n_tries"), 8).alias("worker")).agg(F.count("*").alias("n"))


@query("p1_assign", f"WITH {W1P}, {W1F} SELECT {h('p1', 'fid')} % 8 AS worker, count(*) AS n FROM w1f GROUP BY 1")
def _(spark, d):
    return fixtures.w1_foreign(spark, d).groupBy(join.assign_worker("fid", 8).alias("worker")).agg(F.count("*").alias("n"))


@query("p2_admit", f"""WITH RECURSIVE {W11}, w AS (SELECT shard, fid, arrival_us, row_number() OVER (PARTITION BY shard ORDER BY arrival_us, fid) AS rn FROM w11),
st(shard, rn, busy, fid, ok) AS (SELECT DISTINCT shard, CAST(0 AS BIGINT), CAST([] AS BIGINT[]), CAST(NULL AS BIGINT), CAST(NULL AS BOOLEAN) FROM w
  UNION ALL SELECT w.shard, w.rn, CASE WHEN len(list_filter(busy, lambda x: x + 100000 > w.arrival_us)) < 8 THEN list_concat(list_filter(busy, lambda x: x + 100000 > w.arrival_us), [w.arrival_us]) ELSE list_filter(busy, lambda x: x + 100000 > w.arrival_us) END,
    w.fid, len(list_filter(busy, lambda x: x + 100000 > w.arrival_us)) < 8 FROM st JOIN w ON w.shard = st.shard AND w.rn = st.rn + 1)
SELECT shard AS worker, fid, ok FROM st WHERE fid IS NOT NULL""")
def _(spark, d):
    rows = fixtures.w11_requests(spark, d).withColumnRenamed("shard", "worker")
    return throttle.admit(rows, 8, 100_000).select("worker", "fid", "ok")


@query("p3_inflight", f"""WITH {W11}, c AS (SELECT shard AS worker, at_us, CAST(sum(d) AS BIGINT) AS d FROM (SELECT shard, arrival_us AS at_us, 1 AS d FROM w11 UNION ALL SELECT shard, arrival_us + 100000, -1 FROM w11) GROUP BY 1, 2)
SELECT worker, at_us, CAST(sum(d) OVER (PARTITION BY worker ORDER BY at_us ROWS UNBOUNDED PRECEDING) AS BIGINT) AS n FROM c""")
def _(spark, d):
    rows = fixtures.w11_requests(spark, d).select(F.col("shard").alias("worker"), "arrival_us", (F.col("arrival_us") + 100_000).alias("end_us"))
    return throttle.in_flight(rows, ["worker"], "arrival_us", "end_us")


@query("p6_crash", f"WITH {W11} SELECT shard AS worker, count(*) AS outstanding FROM w11 WHERE arrival_us <= 2000000 AND arrival_us + 100000 > 2000000 GROUP BY 1")
def _(spark, d):
    rows = fixtures.w11_requests(spark, d).select(F.col("shard").alias("worker"), "arrival_us", (F.col("arrival_us") + 100_000).alias("end_us"))
    return losses.on_crash(rows, "arrival_us", "end_us", 2_000_000)


@query("p7_losses", f"WITH {W1M} SELECT count(*) AS claimed, CAST(sum(CASE WHEN {h('ack', 'fid')} % 100 = 0 OR {h('crash', 'fid')} % 10000 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS lost_plain, CAST(sum(CASE WHEN {h('crash', 'fid')} % 10000 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS lost_token FROM w1m")
def _(spark, d):
    return losses.simulate(losses.faults(fixtures.w1_matched(spark, d)))


@query("p8_claim_retries", f"WITH {W2D} SELECT verdict, count(*) AS n, count(DISTINCT fid) AS ids FROM (SELECT fid, CASE WHEN {{'worker': worker, 'process': process, 't': at_us}} <> best THEN 'TAKEN' WHEN k = 0 THEN 'WON' ELSE 'WON_RETRY' END AS verdict FROM (SELECT rk.*, first_value({{'worker': worker, 'process': process, 't': at_us}}) OVER (PARTITION BY fid ORDER BY rn) AS best FROM rk) r, range(3) t(k)) GROUP BY 1")
def _(spark, d):
    sent = losses.claim_retries(fixtures.w2d_requests(spark, d), "request_ts_us", 500_000, 3)
    return claims.claim(sent).groupBy("verdict").agg(F.count("*").alias("n"), F.countDistinct("fid").alias("ids"))


# ---------------------------------------------------------------- audit


def _audited(spark, d):
    m = losses.faults(fixtures.w1_matched(spark, d), 100, 1000)
    led = m.select("fid", F.col("f_ts_us").alias("event_ts_us"), claims.token((F.col("fid") % 5).cast("string"), F.col("fid") % 2, F.col("arr_a_us")).alias("token"))
    return m, led, m.where(~losses.lost(True))


@query("a1_missing", f"WITH {W1P}, {W1F} SELECT fid FROM w1f WHERE ref IS NULL OR {h('crash', 'fid')} % 1000 = 0")
def _(spark, d):
    _, _, out = _audited(spark, d)
    return audit.missing(fixtures.w1_foreign(spark, d), out).select("fid")


@query("a2_classify", f"WITH {W1P}, {W1F} SELECT state, count(*) AS n FROM (SELECT CASE WHEN ref IS NOT NULL AND {h('crash', 'fid')} % 1000 <> 0 THEN 'OK' WHEN f_ts_us < {DAY0 + 5 * DAY_US} THEN 'TOO_OLD' WHEN ref IS NOT NULL THEN 'CLAIMED_NOT_WRITTEN' ELSE 'ORPHAN' END AS state FROM w1f) GROUP BY 1")
def _(spark, d):
    _, led, out = _audited(spark, d)
    f = fixtures.w1_foreign(spark, d).withColumn("event_ts_us", F.col("f_ts_us"))
    return audit.classify(f, out, led, fixtures.w1_primary(spark, d), DAY0 + 5 * DAY_US).groupBy("state").agg(F.count("*").alias("n"))


def _lives(spark):
    rows = [(str(w), p, 0, None if w == 0 else DAY0 + (w * 7) * DAY_US) for w in range(5) for p in range(2)]
    rows += [(str(w), p, DAY0 + (w * 7) * DAY_US, None) for w in range(1, 5) for p in range(2)]
    return spark.createDataFrame(rows, "worker string, process long, start_us long, end_us long")


@query("a3_repairable", f"WITH {W1M} SELECT fid FROM w1m WHERE {h('crash', 'fid')} % 1000 = 0 AND fid % 5 > 0 AND arr_a_us < {DAY0} + (fid % 5) * 7 * {DAY_US}")
def _(spark, d):
    m, led, _ = _audited(spark, d)
    return audit.repairable(m.where(losses.lost(True)), led, _lives(spark)).select("fid")


@query("a4_repair", f"WITH {W1M} SELECT 'WON' AS verdict, count(*) AS n FROM w1m WHERE {h('crash', 'fid')} % 1000 = 0 HAVING count(*) > 0")
def _(spark, d):
    m, led, _ = _audited(spark, d)
    again = m.select("fid", F.col("f_ts_us").alias("event_ts_us"), F.col("arr_b_us").alias("request_ts_us"), claims.token(F.lit("repair"), F.lit(0), F.col("arr_b_us")).alias("token"))
    _, verdicts = audit.repair(led, m.where(losses.lost(True)), again)
    return verdicts.groupBy("verdict").agg(F.count("*").alias("n"))


@query("a6_guarantees", f"WITH {W1M} SELECT CAST(sum(CASE WHEN {h('crash', 'fid')} % 1000 <> 0 THEN 1 ELSE 0 END) AS BIGINT) AS rows_out, 0 AS duplicates, CAST(sum(CASE WHEN {h('crash', 'fid')} % 1000 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS missing FROM w1m")
def _(spark, d):
    m, _, out = _audited(spark, d)
    return audit.guarantees(out, m)


# ---------------------------------------------------------------- primary lookup


@query("k1_dense", f"WITH {W17} SELECT pid, server, process, CAST(off AS BIGINT) AS \"offset\", len FROM lo")
def _(spark, d):
    return sparse.dense(fixtures.w17_log(spark, d))


def _lookups(spark, d):
    return retry.attempts(fixtures.w1_matched(spark, d), "arr_a_us", "p_arrival_us", BACKOFF).select("fid", "ref", "f_ts_us", "p_arrival_us", F.col("try_us").alias("at_us"))


def ring_node():
    return assign(stable_hash(None, "pid"), ring(NODES))


SIZES = [16, 64, 256, 1024]
NODE_SQL = f"nd AS (SELECT pid, {_ring_of('hh', NODES, 'r')} AS node FROM (SELECT pid, {h(None, 'pid')} AS hh FROM w1p))"
FIFO_SQL = f"""{RACE}, {NODE_SQL}, rk AS (SELECT pid, node, p_arrival_us AS ia, row_number() OVER (PARTITION BY node ORDER BY p_arrival_us, pid) AS rank FROM w1p JOIN nd USING (pid)),
ev AS (SELECT node, ia AS t, 0 AS kind, 0 AS fid FROM rk UNION ALL SELECT node, ta, 1, fid FROM wr JOIN nd ON nd.pid = wr.ref),
se AS (SELECT fid, kind, sum(1 - kind) OVER (PARTITION BY node ORDER BY t, kind ROWS UNBOUNDED PRECEDING) AS seen FROM ev),
ff AS (SELECT w.fid, w.ta, w.ref, r.node, w.f_ts_us, w.p_arrival_us, s.seen - r.rank AS behind FROM wr w JOIN se s ON s.fid = w.fid AND s.kind = 1 JOIN rk r ON r.pid = w.ref)"""


def lru_sql(capacity: int) -> str:
    """The trace of every node event by event: what it holds, the least recently used first."""
    return f"""{RACE}, {NODE_SQL}, ev AS (SELECT node, t, kind, tie, key, row_number() OVER (PARTITION BY node ORDER BY t, kind, tie) AS rn FROM
  (SELECT node, p_arrival_us AS t, 0 AS kind, pid AS tie, pid AS key FROM w1p JOIN nd USING (pid) UNION ALL SELECT node, ta, 1, fid, ref FROM wr JOIN nd ON nd.pid = wr.ref)),
st(node, rn, held, hit) AS (SELECT DISTINCT node, CAST(0 AS BIGINT), CAST([] AS BIGINT[]), CAST(NULL AS BOOLEAN) FROM ev
  UNION ALL SELECT e.node, e.rn,
    CASE WHEN kind = 0 THEN list_concat(CASE WHEN len(held) >= {capacity} THEN held[2:] ELSE held END, [key])
         WHEN list_contains(held, key) THEN list_concat(list_filter(held, lambda x: x <> key), [key]) ELSE held END,
    CASE WHEN kind = 1 THEN list_contains(held, key) END
  FROM st JOIN ev e ON e.node = st.node AND e.rn = st.rn + 1)"""


@query("k3_fifo", f"WITH {FIFO_SQL} SELECT count(*) AS n, " + ", ".join(f"CAST(sum(CASE WHEN behind < {c} THEN 1 ELSE 0 END) AS BIGINT) AS hits_{c}" for c in SIZES) + " FROM ff")
def _(spark, d):
    hits = cache.fifo(fixtures.w1_primary(spark, d), _lookups(spark, d), ring_node(), SIZES)
    return n(hits, *[F.sum(F.col(f"hit_{c}").cast("long")).alias(f"hits_{c}") for c in SIZES])


@query("k4_lru", f"WITH RECURSIVE {lru_sql(64)} SELECT node, count(*) AS lookups, CAST(sum(CASE WHEN hit THEN 1 ELSE 0 END) AS BIGINT) AS hits FROM st WHERE hit IS NOT NULL GROUP BY 1")
def _(spark, d):
    hits = cache.lru(fixtures.w1_primary(spark, d), _lookups(spark, d), ring_node(), 64)
    return hits.groupBy("node").agg(F.count("*").alias("lookups"), F.sum(F.col("hit").cast("long")).alias("hits"))


@query("k5_window", f"WITH {RACE} SELECT count(*) AS n, " + ", ".join(f"CAST(sum(CASE WHEN ta - p_arrival_us <= {x * 3_600_000_000} THEN 1 ELSE 0 END) AS BIGINT) AS hits_{x}h" for x in (6, 24, 72, 168)) + " FROM wr")
def _(spark, d):
    rows = _lookups(spark, d)
    return n(rows, *[F.sum(cache.window(rows, "at_us", "p_arrival_us", x * 3_600_000_000).cast("long")).alias(f"hits_{x}h") for x in (6, 24, 72, 168)])


@query("k6_sharded_fifo", f"WITH {FIFO_SQL} SELECT node, count(*) AS n, CAST(sum(CASE WHEN behind < 64 THEN 1 ELSE 0 END) AS BIGINT) AS hits FROM ff GROUP BY 1")
def _(spark, d):
    hits = cache.fifo(fixtures.w1_primary(spark, d), _lookups(spark, d), ring_node(), 64).withColumn("node", assign(stable_hash(None, "ref"), ring(NODES)))
    return hits.groupBy("node").agg(F.count("*").alias("n"), F.sum(F.col("hit").cast("long")).alias("hits"))


@query("k7_cold", f"WITH {RACE} SELECT {day_sql('ta')} AS step, count(*) AS n, CAST(sum(CASE WHEN p_arrival_us >= {MID} AND ta >= p_arrival_us OR ta < {MID} THEN 1 ELSE 0 END) AS BIGINT) AS hits FROM wr GROUP BY 1")
def _(spark, d):
    warm = (F.col("at_us") < MID) | ((F.col("p_arrival_us") >= MID) & (F.col("at_us") >= F.col("p_arrival_us")))
    return _lookups(spark, d).groupBy(day("at_us").alias("step")).agg(F.count("*").alias("n"), F.sum(warm.cast("long")).alias("hits"))


STEP, BYTES = 6 * 3_600_000_000, 1024
IDX = f"""ix AS (SELECT server, process, ts_us, off FROM (SELECT *, lag(ts_us // {STEP}) OVER w AS pt, lag(CAST(floor(off / {BYTES}) AS BIGINT)) OVER w AS pb FROM lo WINDOW w AS (PARTITION BY server, process ORDER BY ts_us, pid))
WHERE pt IS NULL OR pt <> ts_us // {STEP} OR pb <> CAST(floor(off / {BYTES}) AS BIGINT))"""


@query("k8_index", f"WITH {W17}, {IDX} SELECT server, process, ts_us, CAST(off AS BIGINT) AS \"offset\" FROM ix")
def _(spark, d):
    return sparse.build(fixtures.w17_log(spark, d), STEP, BYTES)


def _refs(spark, d):
    log = fixtures.w17_log(spark, d).select(F.col("pid").alias("ref"), "server", "process", "ts_us")
    return fixtures.w1_foreign(spark, d).where("ref is not null").select("fid", "ref").join(log, "ref")


@query("k9_locate", f"""WITH {W1P}, {W1F}, {W17}, {IDX} SELECT f.fid, CAST(max(ix.off) AS BIGINT) AS start, CAST(max(lo.off + lo.len) - max(ix.off) AS BIGINT) AS bytes_read FROM w1f f JOIN lo ON lo.pid = f.ref JOIN ix ON ix.server = lo.server AND ix.process = lo.process AND ix.ts_us <= lo.ts_us GROUP BY 1""")
def _(spark, d):
    log = fixtures.w17_log(spark, d)
    found = sparse.fetch(log, sparse.locate(sparse.build(log, STEP, BYTES), _refs(spark, d), STEP)).where("found_pid = ref")
    return found.select("fid", "start", "bytes_read")


GRID = [(w, m) for w in (3_600_000_000, 6 * 3_600_000_000, DAY_US) for m in (256, 1024, 4096)]


@query("k11_tradeoff", f"""WITH {W1P}, {W1F}, {W17}, g(step_us, step_bytes) AS (VALUES {', '.join(f'(CAST({a} AS BIGINT), CAST({b} AS BIGINT))' for a, b in GRID)}),
e AS (SELECT g.*, lo.*, coalesce(ts_us // step_us <> lag(ts_us // step_us) OVER w OR floor(off / step_bytes) <> lag(floor(off / step_bytes)) OVER w, true) AS is_entry FROM lo, g WINDOW w AS (PARTITION BY step_us, step_bytes, server, process ORDER BY ts_us, pid)),
s AS (SELECT *, max(CASE WHEN is_entry THEN off END) OVER (PARTITION BY step_us, step_bytes, server, process ORDER BY ts_us, pid ROWS UNBOUNDED PRECEDING) AS start FROM e)
SELECT a.step_us, a.step_bytes, entries, lookups, bytes_read, most_read FROM (SELECT step_us, step_bytes, CAST(sum(CASE WHEN is_entry THEN 1 ELSE 0 END) AS BIGINT) AS entries FROM s GROUP BY 1, 2) a
JOIN (SELECT step_us, step_bytes, count(*) AS lookups, CAST(sum(off + len - start) AS BIGINT) AS bytes_read, CAST(max(off + len - start) AS BIGINT) AS most_read FROM w1f f JOIN s ON s.pid = f.ref GROUP BY 1, 2) b ON a.step_us = b.step_us AND a.step_bytes = b.step_bytes""")
def _(spark, d):
    log = fixtures.w17_log(spark, d)
    return sparse.tradeoff(log, _refs(spark, d), GRID)


@query("k12_tiered", f"WITH {FIFO_SQL} SELECT CASE WHEN behind < 256 THEN 'CACHE' ELSE 'INDEX' END AS tier, count(*) AS n FROM ff GROUP BY 1 UNION ALL SELECT 'NONE', count(*) FROM w1f WHERE ref IS NULL")
def _(spark, d):
    hits = cache.fifo(fixtures.w1_primary(spark, d), _lookups(spark, d), ring_node(), 256)
    asked = fixtures.w1_foreign(spark, d).select("fid", "ref", "f_ts_us")
    return tiered.get(asked, fixtures.w1_primary(spark, d), hits).groupBy("tier").agg(F.count("*").alias("n"))


@query("k13_no_cache", f"WITH {W1P}, {W1F} SELECT CASE WHEN ref IS NULL THEN 'NONE' ELSE 'INDEX' END AS tier, count(*) AS n FROM w1f GROUP BY 1")
def _(spark, d):
    return tiered.get(fixtures.w1_foreign(spark, d).select("fid", "ref"), fixtures.w1_primary(spark, d), None).groupBy("tier").agg(F.count("*").alias("n"))


@query("k14_hits", f"WITH {FIFO_SQL} SELECT {day_sql('f_ts_us')} AS step, count(*) AS lookups, CAST(sum(CASE WHEN behind >= 256 THEN 1 ELSE 0 END) AS BIGINT) AS second FROM ff GROUP BY 1")
def _(spark, d):
    look = _lookups(spark, d)
    hits = cache.fifo(fixtures.w1_primary(spark, d), look, ring_node(), 256)
    t = tiered.get(look.select("fid", "ref", "f_ts_us"), fixtures.w1_primary(spark, d), hits).withColumn("at_us", F.col("f_ts_us") - DAY0)
    return tiered.traffic(t, "at_us", DAY_US)


# ---------------------------------------------------------------- baselines


@query("b2_snapshot", f"WITH {W1M} SELECT count(*) AS joined FROM w1m WHERE arr_a_us <= {MID} AND p_arrival_us <= {MID}")
def _(spark, d):
    return baselines.snapshot_join(fixtures.w1_matched(spark, d), "arr_a_us", "p_arrival_us", MID).agg(F.count("*").alias("joined"))


WIDTHS = [k * DAY_US for k in (30, 90, 365, 1825)]


@query("b3_window", f"SELECT count(*) AS pairs, width_us, CAST(sum(CASE WHEN abs(epoch_us(l_shipdate) - epoch_us(o_orderdate)) <= width_us THEN 1 ELSE 0 END) AS BIGINT) AS kept FROM lineitem JOIN orders ON l_orderkey = o_orderkey, (VALUES {', '.join(f'(CAST({w} AS BIGINT))' for w in WIDTHS)}) v(width_us) GROUP BY width_us")
def _(spark, d):
    p = fixtures.w2_primary(spark, d).select(F.col("pid").alias("ref"), "p_ts_us")
    return baselines.window_join(fixtures.w2_foreign(spark, d).join(p, "ref"), "f_ts_us", "p_ts_us", WIDTHS)


@query("b4_embed", f"WITH {W1P}, {W1F} SELECT count(*) AS events, CAST(sum(CASE WHEN length(p.props) <= 8 THEN 1 ELSE 0 END) AS BIGINT) AS fit, CAST(sum(length(p.props)) AS BIGINT) AS bytes FROM w1f f JOIN w1p p ON f.ref = p.pid")
def _(spark, d):
    out = join.join_events(fixtures.w1_foreign(spark, d), fixtures.w1_primary(spark, d), fixtures.W1)
    return baselines.embed_payload(out, F.col("primary.props"), 8)


@query("b5_single", f"""WITH {W1M} SELECT {day_sql('f_ts_us')} AS step, count(*) AS joinable, CAST(sum(CASE WHEN arr_b_us >= {OUTAGE[0]} AND arr_b_us < {OUTAGE[1]} THEN 0 ELSE 1 END) AS BIGINT) AS in_time FROM w1m GROUP BY 1""")
def _(spark, d):
    up = ~((F.col("arr_b_us") >= OUTAGE[0]) & (F.col("arr_b_us") < OUTAGE[1]))
    return fixtures.w1_matched(spark, d).groupBy(day("f_ts_us").alias("step")).agg(F.count("*").alias("joinable"), F.sum(up.cast("long")).alias("in_time"))


@query("b6_uncoordinated", f"WITH {RACE} SELECT count(*) AS rows_out, count(DISTINCT fid) AS distinct_out, count(*) - count(DISTINCT fid) AS duplicates FROM (SELECT fid FROM wt WHERE ta IS NOT NULL UNION ALL SELECT fid FROM wt WHERE tb IS NOT NULL)")
def _(spark, d):
    return baselines.uncoordinated(with_race(spark, d, prechecked=False), ["A", "B"])


@query("b10_no_precheck", f"WITH {RACE} SELECT count(*) AS joined, count(*) AS redundant, count(*) * 2 AS attempts FROM wr")
def _(spark, d):
    return measures.redundancy(with_race(spark, d, prechecked=False))


@query("b12_atomic", f"""WITH {W1P}, {W1F}, {offsets_sql(BACKOFF)}, t AS (SELECT f.fid, f.f_ts_us // 3600000000 AS batch, min(f.arr_a_us + o) FILTER (WHERE f.arr_a_us + o >= p.p_arrival_us) AS try_us FROM w1f f LEFT JOIN w1p p ON f.ref = p.pid, off GROUP BY 1, 2)
SELECT CAST(batch AS BIGINT) AS batch, count(*) AS n, count(*) = count(try_us) AS complete, CASE WHEN count(*) = count(try_us) THEN max(try_us) END AS ready_us FROM t GROUP BY 1""")
def _(spark, d):
    f = fixtures.w1_foreign(spark, d).join(fixtures.w1_primary(spark, d).select(F.col("pid").alias("ref"), "p_arrival_us"), "ref", "left")
    tried = retry.attempts(f, "arr_a_us", "p_arrival_us", BACKOFF)
    return baselines.batch_atomic(tried, F.floor(F.col("f_ts_us") / 3_600_000_000).cast("long"), "try_us")


@query("b14_affinity", f"WITH {W1P}, {W1F} SELECT user_id % 8 AS worker, count(*) AS n FROM w1f WHERE ref IS NOT NULL GROUP BY 1")
def _(spark, d):
    return baselines.file_affinity(fixtures.w1_foreign(spark, d).where("ref is not null"), F.col("user_id"), 8)


@query("b15_staged", f"WITH {RACE} SELECT count(*) AS n, CAST(sum(((ready_us // 5000000 + 1) + 2) * 5000000 - ready_us) AS BIGINT) AS added_us FROM wr")
def _(spark, d):
    r = baselines.staged_latency(with_race(spark, d), "f_ts_us", "ready_us", 3, 5_000_000)
    return n(r, F.sum(F.col("staged_us") - F.col("ready_us")).alias("added_us"))


# ---------------------------------------------------------------- measures


def _pct(col: str) -> str:
    return f"count(*) AS n, CAST(floor(sum(ready_us - f_ts_us) / count(*)) AS BIGINT) AS mean_us, " + ", ".join(f"round(quantile_cont({col}, {p}), 6) AS p{round(p * 100)}_s" for p in (0.5, 0.9, 0.99))


@query("m1_latency", f"WITH {RACE} SELECT {_pct('s')} FROM (SELECT ready_us, f_ts_us, (ready_us - f_ts_us) / 1e6 AS s FROM wr)")
def _(spark, d):
    return measures.latency(with_race(spark, d), "f_ts_us", "ready_us")


@query("m1_latency_by_day", f"WITH {RACE} SELECT step, {_pct('s')} FROM (SELECT ready_us, f_ts_us, {day_sql('f_ts_us')} AS step, (ready_us - f_ts_us) / 1e6 AS s FROM wr) GROUP BY 1")
def _(spark, d):
    return measures.latency(with_race(spark, d), "f_ts_us", "ready_us", day("f_ts_us"))


@query("m6_redundant", f"WITH {RACE} SELECT count(*) AS joined, CAST(sum(n_redundant) AS BIGINT) AS redundant, CAST(count(*) + sum(n_redundant) AS BIGINT) AS attempts FROM wr")
def _(spark, d):
    return measures.redundancy(with_race(spark, d))


TAUS = [1, 5, 7, 10, 60, 3600, 86400, 172800, 604800]


@query("m10_complete", f"WITH {RACE} SELECT count(*) AS joinable, within_s, CAST(sum(CASE WHEN (ready_us - f_ts_us) / 1e6 <= within_s THEN 1 ELSE 0 END) AS BIGINT) AS joined FROM wr, (VALUES {', '.join(f'(CAST({t} AS BIGINT))' for t in TAUS)}) v(within_s) GROUP BY within_s")
def _(spark, d):
    return measures.completeness(with_race(spark, d), "f_ts_us", "ready_us", TAUS)


@query("m13_throughput", f"WITH {RACE} SELECT CAST(floor(ready_us / 60000000) AS BIGINT) AS step, count(*) AS n FROM wr GROUP BY 1")
def _(spark, d):
    return measures.throughput(with_race(spark, d), "ready_us", 60_000_000)


@query("m14_volume", "SELECT CASE event_type WHEN 'click' THEN 'foreign' ELSE 'primary' END AS stream, count(*) AS rows, CAST(sum(length(props)) AS BIGINT) AS bytes FROM events WHERE event_type IN ('click', 'view') GROUP BY 1")
def _(spark, d):
    e = table(spark, d, "events")
    return measures.volume(e.where("event_type = 'click'"), F.length("props"), "foreign").unionByName(measures.volume(e.where("event_type = 'view'"), F.length("props"), "primary"))


#: Site, and when it is down.
DOWN = [("A", DAY0 + 15 * DAY_US + DAY_US // 2, DAY0 + 17 * DAY_US), ("B", *OUTAGE), ("A", DAY0 + 20 * DAY_US, DAY0 + 21 * DAY_US)]


@query("m17_avail", f"""WITH x(site, s, e) AS (VALUES {', '.join(map(str, DOWN))}), t AS (SELECT {DAY0} + k * 3600000000 AS t FROM range(720) r(k)),
u AS (SELECT t, max(CASE WHEN site = 'A' THEN 1 ELSE 0 END) AS a, max(CASE WHEN site = 'B' THEN 1 ELSE 0 END) AS b FROM t LEFT JOIN x ON t >= s AND t < e GROUP BY 1)
SELECT count(*) AS hours, CAST(sum(1 - a) AS BIGINT) AS only_a, CAST(sum(1 - b) AS BIGINT) AS only_b, CAST(sum(1 - a * b) AS BIGINT) AS two_sites FROM u""")
def _(spark, d):
    hours = spark.range(720).select((F.lit(DAY0) + F.col("id") * 3_600_000_000).alias("t"))
    return measures.availability(hours, "t", DOWN, ["A", "B"])


@query("m19_recall", f"WITH {W1M} SELECT CAST(sum(CASE WHEN arr_a_us >= p_arrival_us THEN 1 ELSE 0 END) AS BIGINT) AS \"right\", 0 AS wrong, CAST(sum(CASE WHEN arr_a_us < p_arrival_us THEN 1 ELSE 0 END) AS BIGINT) AS missed FROM w1m")
def _(spark, d):
    m = fixtures.w1_matched(spark, d)
    return measures.recall(m.where("arr_a_us >= p_arrival_us").select("fid", "ref"), m.select("fid", "ref"))


@query("m21_io_saved", f"WITH {FIFO_SQL} SELECT count(*) AS lookups, CAST(sum(CASE WHEN behind < 256 THEN 1 ELSE 0 END) AS BIGINT) AS seeks_saved, (SELECT CAST(sum(length(props) + 40) AS BIGINT) FROM w1p) AS fill_bytes, CAST(sum(CASE WHEN behind < 256 THEN 65536 ELSE 0 END) AS BIGINT) AS bytes_worth FROM ff")
def _(spark, d):
    p = fixtures.w1_primary(spark, d)
    look = _lookups(spark, d)
    return measures.io_saved(look, cache.fifo(p, look, ring_node(), 256), p, 65536)


@query("m22_hits_vs_traffic", f"WITH {FIFO_SQL} SELECT thin, count(*) AS lookups, CAST(sum(CASE WHEN behind >= 256 THEN 1 ELSE 0 END) AS BIGINT) AS second FROM ff, (VALUES (1), (2), (4)) v(thin) WHERE {h('thin', 'fid')} % thin = 0 GROUP BY 1")
def _(spark, d):
    hits = cache.fifo(fixtures.w1_primary(spark, d), _lookups(spark, d), ring_node(), 256)
    each = hits.withColumn("thin", F.explode(F.array(F.lit(1), F.lit(2), F.lit(4)))).where(stable_hash("thin", "fid") % F.col("thin") == 0)
    return each.groupBy("thin").agg(F.count("*").alias("lookups"), F.sum((~F.col("hit")).cast("long")).alias("second"))


# ---------------------------------------------------------------- conflicts, many pairs, many primaries


def _tied(spark, d):
    """Every request, and a third of them once more with the same id, token and time."""
    r = fixtures.w2d_requests(spark, d)
    return r.unionByName(r.where(stable_hash("tie", "fid") % 3 == 0))


@query("cl2_ties", f"""WITH {W2D}, tt AS (SELECT * FROM rq UNION ALL SELECT * FROM rq WHERE {h('tie', 'fid')} % 3 = 0),
tr AS (SELECT *, row_number() OVER w AS n, first_value({{'w': worker, 'p': process, 't': at_us}}) OVER w AS best FROM tt WINDOW w AS (PARTITION BY fid ORDER BY at_us, worker, process))
SELECT fid, at_us, worker, process, CASE WHEN n = 1 THEN 'WON' WHEN best = {{'w': worker, 'p': process, 't': at_us}} THEN 'WON_RETRY' ELSE 'TAKEN' END AS verdict FROM tr""")
def _(spark, d):
    return claims.claim(_tied(spark, d)).select("fid", F.col("request_ts_us").alias("at_us"), "token.worker", "token.process", "verdict")


@query("cl2_one_won", f"WITH {W2D} SELECT count(DISTINCT fid) AS won, count(DISTINCT fid) AS won_ids FROM rq")
def _(spark, d):
    return claims.new_entries(claims.claim(_tied(spark, d))).agg(F.count("*").alias("won"), F.countDistinct("fid").alias("won_ids"))


@query("j10_pairs", f"""WITH {W1P}, {W1F} SELECT 'clicks' AS pair, CASE WHEN p.pid IS NULL THEN 'WAITING' WHEN f.fid % 3 = 0 THEN 'ALREADY' ELSE 'WON' END AS verdict, count(*) AS n FROM w1f f LEFT JOIN w1p p ON p.pid = f.ref GROUP BY 1, 2
UNION ALL SELECT 'labels', CASE WHEN d.doc_id IS NULL THEN 'WAITING' ELSE 'WON' END, count(*) FROM labels l LEFT JOIN documents d USING (doc_id) GROUP BY 1, 2""")
def _(spark, d):
    f, p = fixtures.w1_foreign(spark, d), fixtures.w1_primary(spark, d)
    known, _ = join.split_joinable(f, p, fixtures.W1)
    t = claims.token(F.lit("w1"), F.lit(1), F.col("f_ts_us"))
    ledger = known.where("fid % 3 = 0").select(F.concat(F.lit("clicks/"), F.col("fid").cast("string")).alias("fid"), F.col("f_ts_us").alias("event_ts_us"), t.alias("token"))
    out = join.run_many({"clicks": (f, p, fixtures.W1), "labels": (*_w3(spark, d), StreamSpec())}, ledger)
    return out.groupBy("pair", "verdict").agg(F.count("*").alias("n"))


@query("j11_claim", f"""WITH {W1P}, {W1F} SELECT CASE WHEN p.pid IS NOT NULL AND c.c_custkey IS NOT NULL THEN 'WON' ELSE 'WAITING' END AS verdict, count(*) AS n
FROM w1f f LEFT JOIN w1p p ON p.pid = f.ref LEFT JOIN customer c ON c.c_custkey = f.user_id AND c.c_custkey % 4 <> 0 GROUP BY 1""")
def _(spark, d):
    f = fixtures.w1_foreign(spark, d).select("fid", "ref", "user_id", "f_ts_us")
    people = table(spark, d, "customer").where("c_custkey % 4 <> 0").select("c_custkey", "c_name")
    out = multi.join_all(f, [("view", fixtures.w1_primary(spark, d), "ref", "pid"), ("who", people, "user_id", "c_custkey")])
    return multi.claim_complete(out, claims.token(F.lit("w"), F.lit(0), F.col("f_ts_us")), "f_ts_us").groupBy("verdict").agg(F.count("*").alias("n"))


@query("j1_join_w5_orders", "SELECT o_orderkey AS fid, c_name, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
def _(spark, d):
    f = table(spark, d, "orders").select(F.col("o_orderkey").alias("fid"), F.col("o_custkey").alias("ref"), F.lit(0).alias("f_ts_us"))
    p = table(spark, d, "customer").select(F.col("c_custkey").alias("pid"), F.lit(0).alias("p_ts_us"), "c_name", "c_mktsegment")
    return join.join_events(f, p, StreamSpec()).select("fid", "primary.c_name", "primary.c_mktsegment")


# ---------------------------------------------------------------- parameters of caches, batches and retries


@query("w9_lru", " UNION ALL ".join(f"SELECT * FROM (WITH RECURSIVE {lru_sql(c)} SELECT {c} AS capacity, count(*) AS lookups, CAST(sum(CASE WHEN hit THEN 1 ELSE 0 END) AS BIGINT) AS hits FROM st WHERE hit IS NOT NULL)" for c in (16, 64, 256)))
def _(spark, d):
    out = None
    for c in (16, 64, 256):
        one = cache.lru(fixtures.w1_primary(spark, d), _lookups(spark, d), ring_node(), c).agg(F.lit(c).alias("capacity"), F.count("*").alias("lookups"), F.sum(F.col("hit").cast("long")).alias("hits"))
        out = one if out is None else out.unionByName(one)
    return out


RTTS = [83_000, 100_000, 167_000]


@query("w11_rtt", f"WITH {W11}, s AS (SELECT shard, c AS commit_us, arrival_us // c AS slot, count(*) AS k FROM w11, (VALUES {', '.join(f'(CAST({c} AS BIGINT))' for c in RTTS)}) v(c) GROUP BY 1, 2, 3) SELECT commit_us, shard, CAST(sum(k) AS BIGINT) AS requests, count(*) AS transactions, round(count(*) / ((max(slot) - min(slot) + 1) * (commit_us / 1e6)), 4) AS transactions_per_s, round(sum(k) / count(*), 4) AS mean_batch FROM s GROUP BY 1, 2")
def _(spark, d):
    out = None
    for c in RTTS:
        one = groupcommit.effect(groupcommit.by_slot(fixtures.w11_requests(spark, d), c), c).select(F.lit(c).cast("long").alias("commit_us"), "shard", "requests", "transactions", "transactions_per_s", "mean_batch")
        out = one if out is None else out.unionByName(one)
    return out


@query("m12_orphan_share", f"WITH {W1P}, {W1F} SELECT count(*) AS events, CAST(sum(CASE WHEN ref IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS orphans, round(sum(CASE WHEN ref IS NULL THEN 1 ELSE 0 END) / count(*), 6) AS share FROM w1f")
def _(spark, d):
    f = fixtures.w1_foreign(spark, d)
    p = fixtures.w1_primary(spark, d).select(F.col("pid").alias("ref"), "p_arrival_us")
    long = RetryPolicy(base=30.0, factor=2.0, max_tries=14, orphan_age=3600.0)
    done = retry.outcome(f.join(p, "ref", "left"), "arr_a_us", "p_arrival_us", "f_ts_us", long)
    gone = F.sum((F.col("status") == retry.ORPHAN).cast("long"))
    return done.agg(F.count("*").alias("events"), gone.alias("orphans"), F.round(gone / F.count("*"), 6).alias("share"))


@query("k10_slack", f"""WITH {W1P}, {W1F}, lg AS (SELECT user_id % 8 AS server, user_id % 3 AS process, epoch_us(ts) AS ts_us, event_id AS pid, length(props) + 40 AS len, epoch_us(ts) + 1000000 * ({h('jit', 'event_id')} % 3600) AS w FROM events WHERE event_type = 'view'),
lo AS (SELECT *, sum(len) OVER (PARTITION BY server, process ORDER BY w, pid ROWS UNBOUNDED PRECEDING) - len AS off, max(ts_us) OVER (PARTITION BY server, process ORDER BY w, pid ROWS UNBOUNDED PRECEDING) AS high FROM lg)
SELECT f.fid, CAST(coalesce((SELECT max(e.off) FROM lo e WHERE e.server = r.server AND e.process = r.process AND e.high < r.ts_us - 3600000000 AND e.first), 0) AS BIGINT) AS start FROM w1f f JOIN lo r ON r.pid = f.ref""".replace("FROM lg)", "FROM lg), le AS (SELECT *, coalesce(high // 21600000000 <> lag(high // 21600000000) OVER (PARTITION BY server, process ORDER BY w, pid), true) AS first FROM lo)").replace("FROM lo e", "FROM le e"))
def _(spark, d):
    log = fixtures.w17_log(spark, d).withColumn("written_us", F.col("ts_us") + MICROS * (stable_hash("jit", "pid") % 3600))
    index = sparse.build_unsorted(log, "written_us", STEP)
    return sparse.locate_unsorted(index, _refs(spark, d), 3_600_000_000).select("fid", "start")


# ---------------------------------------------------------------- live


def _live_folder(spark: SparkSession) -> str:
    import tempfile
    import uuid

    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return f"{at or tempfile.gettempdir()}/live-{uuid.uuid4().hex}"


def _increments(spark, d, at: str):
    """Clicks as files of a growing folder: two parts, the second with repeats of the first and of itself."""
    f = fixtures.w1_foreign(spark, d).select("fid", "ref", "f_ts_us", "arr_a_us")
    half = stable_hash("half", "fid") % 2
    again = f.where(stable_hash("again", "fid") % 3 == 0)
    f.where(half == 0).unionByName(f.where((half == 0) & (stable_hash("twice", "fid") % 5 == 0))).coalesce(1).write.parquet(f"{at}/in/a")
    f.where(half == 1).unionByName(again).unionByName(again).coalesce(1).write.parquet(f"{at}/in/b")
    return f


def _site(spark, d, at: str, name: str):
    from .streaming.microbatch import Engine

    return Engine(spark, f"{at}/{name}", StreamSpec(), lambda: fixtures.w1_primary(spark, d).select("pid", "p_ts_us", "value"), query=name, ledger=f"{at}/ledger")


LIVE_SQL = f"WITH {W1P}, {W1F} SELECT f.fid, count(*) AS n FROM w1f f JOIN w1p p ON f.ref = p.pid GROUP BY 1"


@query("d7_live_output", LIVE_SQL)
def _(spark, d):
    from .io.ingest import growing

    at = _live_folder(spark)
    f = _increments(spark, d, at)
    engine = _site(spark, d, at, "a")
    engine.start(growing(spark, f"{at}/in/*", f.schema)).awaitTermination()
    return engine.output().groupBy("fid").agg(F.count("*").alias("n"))


@query("o7_two_sites_live", LIVE_SQL)
def _(spark, d):
    """Both sites read the whole stream; B is down for the second half of A's run and catches up."""
    at = _live_folder(spark)
    _increments(spark, d, at)
    first, second = (spark.read.parquet(f"{at}/in/{x}") for x in "ab")
    a, b = _site(spark, d, at, "a"), _site(spark, d, at, "b")
    part = F.pmod(F.xxhash64("fid"), F.lit(2))
    a.step(first.where(part == 0), 0)
    b.step(first, 0)
    a.step(first.where(part == 1).unionByName(second), 1)
    b.step(second, 1)
    return a.output().select("fid").unionByName(b.output().select("fid")).groupBy("fid").agg(F.count("*").alias("n"))
