"""Operators and functions that users need around the methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .io.catalog import micros, table
from .operators import joins

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str):
    def add(fn):
        QUERIES[name] = fn
        ORACLES[name] = sql
        return fn

    return add


def ev(spark, d):
    return table(spark, d, "events")


CLICKS = "(SELECT * FROM events WHERE event_type = 'click')"
VIEWS = "(SELECT * FROM events WHERE event_type = 'view')"


@query("scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in ("region", "nation", "customer", "orders", "lineitem", "events", "documents", "pages")))
def _(spark, d):
    out = None
    for t in ("region", "nation", "customer", "orders", "lineitem", "events", "documents", "pages"):
        one = table(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("scan_pruned", "SELECT event_id, event_type FROM events WHERE user_id BETWEEN 3 AND 7 AND event_type IN ('click', 'view') AND props LIKE '%1%' AND value IS NOT NULL")
def _(spark, d):
    return ev(spark, d).where(F.col("user_id").between(3, 7) & F.col("event_type").isin("click", "view") & F.col("props").like("%1%") & F.col("value").isNotNull()).select("event_id", "event_type")


@query("proj_joined_log", "SELECT event_id, upper(event_type) AS kind, CASE WHEN value > 50 THEN 'high' WHEN value > 10 THEN 'mid' ELSE 'low' END AS band, CAST(user_id AS VARCHAR) AS u FROM events")
def _(spark, d):
    band = F.when(F.col("value") > 50, "high").when(F.col("value") > 10, "mid").otherwise("low")
    return ev(spark, d).select("event_id", F.upper("event_type").alias("kind"), band.alias("band"), F.col("user_id").cast("string").alias("u"))


@query("filter_joinable", f"SELECT c.event_id FROM {CLICKS} c WHERE EXISTS (SELECT 1 FROM {VIEWS} v WHERE v.user_id = c.user_id AND v.event_id < c.event_id)")
def _(spark, d):
    e = ev(spark, d).select("event_id", "user_id", "event_type")
    first = e.where("event_type = 'view'").groupBy("user_id").agg(F.min("event_id").alias("first"))
    return e.where("event_type = 'click'").join(first, "user_id").where("first < event_id").select("event_id")


@query("join_inner", "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
def _(spark, d):
    o, c = table(spark, d, "orders"), table(spark, d, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).select("o_orderkey", "c_name")


@query("join_semi", "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def _(spark, d):
    o, x = table(spark, d, "orders"), table(spark, d, "lineitem")
    return o.join(x, o.o_orderkey == x.l_orderkey, "left_semi").select("o_orderkey")


@query("join_anti", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def _(spark, d):
    o, x = table(spark, d, "orders"), table(spark, d, "lineitem")
    return o.join(x, o.o_orderkey == x.l_orderkey, "left_anti").select("o_orderkey")


@query("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def _(spark, d):
    o, c = table(spark, d, "orders"), table(spark, d, "customer")
    return c.join(o, o.o_custkey == c.c_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("join_full", f"SELECT coalesce(a.user_id, b.user_id) AS user_id, a.n AS clicks, b.n AS errors FROM (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'click' AND value > 60 GROUP BY 1) a FULL JOIN (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'error' AND value > 60 GROUP BY 1) b ON a.user_id = b.user_id")
def _(spark, d):
    by = lambda t, name: ev(spark, d).where((F.col("event_type") == t) & (F.col("value") > 60)).groupBy("user_id").agg(F.count("*").alias(name))
    return by("click", "clicks").join(by("error", "errors"), "user_id", "full_outer")


@query("join_cross_small", "SELECT r_name, n_name FROM region, nation")
def _(spark, d):
    return table(spark, d, "nation").crossJoin(F.broadcast(table(spark, d, "region"))).select("r_name", "n_name")


@query("join_range", "SELECT event_id, k FROM events JOIN (SELECT k, 1704067200000000 + k * 100000000000 AS s, 1704067200000000 + k * 100000000000 + 150000000000 AS e FROM range(20) r(k)) w ON epoch_us(ts) >= s AND epoch_us(ts) < e")
def _(spark, d):
    r = spark.range(20).select(F.col("id").alias("k"), (F.lit(1704067200000000) + F.col("id") * 100000000000).alias("s")).withColumn("e", F.col("s") + 150000000000)
    return joins.ranged(ev(spark, d).select("event_id", micros("ts").alias("at")), "at", r, "s", "e", 100000000000).select("event_id", "k")


@query("join_interval", f"SELECT c.event_id AS c, v.event_id AS v FROM {CLICKS} c JOIN {VIEWS} v ON c.user_id = v.user_id AND v.ts <= c.ts AND v.ts > c.ts - INTERVAL 1 HOUR")
def _(spark, d):
    e = ev(spark, d).select("event_id", "user_id", "event_type", micros("ts").alias("at"))
    c, v = e.where("event_type = 'click'").alias("c"), e.where("event_type = 'view'").alias("v")
    on = (F.col("c.user_id") == F.col("v.user_id")) & (F.col("v.at") <= F.col("c.at")) & (F.col("v.at") > F.col("c.at") - 3_600_000_000)
    return c.join(v, on).select(F.col("c.event_id").alias("c"), F.col("v.event_id").alias("v"))


@query("join_asof", f"SELECT c.event_id, (SELECT arg_max(v.value, (v.ts, v.event_id)) FROM {VIEWS} v WHERE v.user_id = c.user_id AND v.ts <= c.ts) AS last_value FROM {CLICKS} c")
def _(spark, d):
    e = ev(spark, d).withColumn("at", micros("ts"))
    left = e.where("event_type = 'click'").select("event_id", "user_id", "at")
    return joins.as_of(left, e.where("event_type = 'view'"), "user_id", "at", "at", "value", "event_id", "last_value").select("event_id", "last_value")


@query("join_salted", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def _(spark, d):
    p = table(spark, d, "part").select(F.col("p_partkey").alias("k"), "p_brand")
    x = table(spark, d, "lineitem").select(F.col("l_partkey").alias("k"), "l_orderkey")
    return joins.salted(x, p, "k", 4, "l_orderkey").groupBy("p_brand").agg(F.count("*").alias("n"))


@query("agg_basic", "SELECT event_type, count(*) AS n, min(value) AS low, max(value) AS high, CAST(sum(user_id) AS BIGINT) AS users, CAST(sum(CAST(value AS DECIMAL(18, 4))) AS DECIMAL(38, 4)) AS total FROM events GROUP BY 1")
def _(spark, d):
    return ev(spark, d).groupBy("event_type").agg(F.count("*").alias("n"), F.min("value").alias("low"), F.max("value").alias("high"), F.sum("user_id").alias("users"), F.sum(F.col("value").cast("decimal(18,4)")).cast("decimal(38,4)").alias("total"))


@query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT props) AS kinds FROM events GROUP BY 1")
def _(spark, d):
    return ev(spark, d).groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.countDistinct("props").alias("kinds"))


@query("agg_min_by", "SELECT user_id, arg_min(event_id, (ts, event_id)) AS first_id, arg_max(event_type, (ts, event_id)) AS last_type FROM events GROUP BY 1")
def _(spark, d):
    at = F.struct("ts", "event_id")
    return ev(spark, d).groupBy("user_id").agg(F.min_by("event_id", at).alias("first_id"), F.max_by("event_type", at).alias("last_type"))


@query("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY 1")
def _(spark, d):
    return ev(spark, d).groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.9), 6).alias("p90"))


@query("agg_filter", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, bool_or(value > 90) AS any_high, bool_and(value > 1) AS all_low FROM events GROUP BY 1")
def _(spark, d):
    return ev(spark, d).groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.bool_or(F.col("value") > 90).alias("any_high"), F.bool_and(F.col("value") > 1).alias("all_low"))


def _grouped(name: str, clause: str, method: str) -> None:
    sql = f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {clause}"

    @query(name, sql)
    def _(spark, d):
        o = table(spark, d, "orders")
        if method == "sets":
            return o.groupingSets([("o_orderstatus",), ("o_orderpriority",)], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))
        return getattr(o, method)("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


_grouped("agg_cube", "CUBE (o_orderstatus, o_orderpriority)", "cube")
_grouped("agg_rollup", "ROLLUP (o_orderstatus, o_orderpriority)", "rollup")
_grouped("agg_grouping_sets", "GROUPING SETS ((o_orderstatus), (o_orderpriority))", "sets")


@query("agg_pivot", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS \"view\" FROM events GROUP BY 1")
def _(spark, d):
    return ev(spark, d).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).fillna(0)


BY_USER = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"


def _w():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@query("win_rank", "SELECT event_id, row_number() OVER (PARTITION BY event_type ORDER BY value, event_id) AS rn, rank() OVER (PARTITION BY event_type ORDER BY user_id) AS rk, dense_rank() OVER (PARTITION BY event_type ORDER BY user_id) AS dr FROM events")
def _(spark, d):
    w = Window.partitionBy("event_type")
    return ev(spark, d).select("event_id", F.row_number().over(w.orderBy("value", "event_id")).alias("rn"), F.rank().over(w.orderBy("user_id")).alias("rk"), F.dense_rank().over(w.orderBy("user_id")).alias("dr"))


@query("win_lag", f"SELECT event_id, lag(event_id) {BY_USER} AS before, lead(event_type) {BY_USER} AS after FROM events")
def _(spark, d):
    return ev(spark, d).select("event_id", F.lag("event_id").over(_w()).alias("before"), F.lead("event_type").over(_w()).alias("after"))


@query("win_running", "SELECT event_id, CAST(sum(user_id) OVER (PARTITION BY event_type ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS s, max(value) OVER (PARTITION BY event_type ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS m FROM events")
def _(spark, d):
    w = Window.partitionBy("event_type").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return ev(spark, d).select("event_id", F.sum("user_id").over(w).alias("s"), F.max("value").over(w).alias("m"))


@query("win_range_3d", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 259200000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(spark, d):
    e = ev(spark, d).withColumn("at", micros("ts"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("at").rangeBetween(-259_200_000_000, 0)).alias("n"))


@query("win_cume", "SELECT event_id, round(cume_dist() OVER (PARTITION BY event_type ORDER BY value), 9) AS c, ntile(4) OVER (PARTITION BY event_type ORDER BY value, event_id) AS q FROM events")
def _(spark, d):
    w = Window.partitionBy("event_type")
    return ev(spark, d).select("event_id", F.round(F.cume_dist().over(w.orderBy("value")), 9).alias("c"), F.ntile(4).over(w.orderBy("value", "event_id")).cast("long").alias("q"))


@query("topk_global", "SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT 20")
def _(spark, d):
    return ev(spark, d).select("event_id", "value").orderBy(F.desc("value"), "event_id").limit(20)


@query("topk_per_user", "SELECT user_id, event_id FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS rn FROM events) WHERE rn <= 3")
def _(spark, d):
    return joins.top_per_group(ev(spark, d), ["user_id"], [F.desc("value"), F.col("event_id")], 3).select("user_id", "event_id")


@query("set_union", "SELECT user_id FROM events UNION SELECT c_custkey FROM customer")
def _(spark, d):
    return ev(spark, d).select("user_id").union(table(spark, d, "customer").select("c_custkey")).distinct()


@query("set_intersect", "SELECT o_custkey AS k FROM orders INTERSECT SELECT user_id FROM events")
def _(spark, d):
    return table(spark, d, "orders").select(F.col("o_custkey").alias("k")).intersect(ev(spark, d).select("user_id"))


@query("set_except_all", "SELECT l_orderkey AS k FROM lineitem EXCEPT ALL SELECT o_orderkey FROM orders")
def _(spark, d):
    return table(spark, d, "lineitem").select(F.col("l_orderkey").alias("k")).exceptAll(table(spark, d, "orders").select("o_orderkey"))


@query("fn_url_host", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, starts_with(url, 'https') AS secure FROM pages")
def _(spark, d):
    return table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.col("url").startswith("https").alias("secure"))


@query("fn_string", "SELECT event_id, concat_ws('-', event_type, CAST(user_id AS VARCHAR)) AS a, lpad(CAST(user_id AS VARCHAR), 6, '0') AS b, md5(props) AS c, levenshtein(event_type, 'views') AS lev, length(props) AS n, split_part(event_type, 'i', 1) AS s FROM events")
def _(spark, d):
    return ev(spark, d).select("event_id", F.concat_ws("-", "event_type", F.col("user_id").cast("string")).alias("a"), F.lpad(F.col("user_id").cast("string"), 6, "0").alias("b"), F.md5(F.col("props").cast("binary")).alias("c"), F.levenshtein("event_type", F.lit("views")).cast("long").alias("lev"), F.length("props").cast("long").alias("n"), F.split_part("event_type", F.lit("i"), F.lit(1)).alias("s"))


@query("fn_date", "SELECT event_id, epoch_us(date_trunc('hour', ts)) AS hour_us, CAST(year(ts) AS INTEGER) AS y, CAST(month(ts) AS INTEGER) AS m, CAST(day(ts) AS INTEGER) AS dd, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS since FROM events")
def _(spark, d):
    at = F.col("ts")
    return ev(spark, d).select("event_id", micros(F.date_trunc("hour", at).cast("timestamp_ntz")).alias("hour_us"), F.year(at).alias("y"), F.month(at).alias("m"), F.dayofmonth(at).alias("dd"), F.datediff(F.to_date(at), F.lit("2024-01-01").cast("date")).alias("since"))


@query("fn_math", "SELECT event_id, (event_id * 7 + 3) % 11 AS a, greatest(event_id, user_id) AS b, least(event_id, user_id) AS c, event_id & 7 AS e, event_id << 2 AS f, CAST(floor(value) AS BIGINT) AS g, event_id // 9 AS i FROM events")
def _(spark, d):
    k = F.col("event_id")
    return ev(spark, d).select("event_id", F.pmod(k * 7 + 3, F.lit(11)).alias("a"), F.greatest("event_id", "user_id").alias("b"), F.least("event_id", "user_id").alias("c"), k.bitwiseAND(F.lit(7)).alias("e"), F.shiftleft("event_id", 2).alias("f"), F.floor("value").alias("g"), F.expr("event_id div 9").alias("i"))


@query("fn_array", "SELECT vec_id, len(embedding) AS n, round(CAST(list_max(embedding) AS DOUBLE), 5) AS high, round(CAST(embedding[1] AS DOUBLE), 5) AS first FROM embeddings")
def _(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.array_max("embedding").cast("double"), 5).alias("high"), F.round(F.element_at("embedding", 1).cast("double"), 5).alias("first"))


@query("fn_map", "SELECT event_type, CAST(max(user_id) AS BIGINT) AS top FROM events GROUP BY 1")
def _(spark, d):
    m = ev(spark, d).groupBy("event_type").agg(F.max("user_id").alias("top")).agg(F.map_from_entries(F.collect_list(F.struct("event_type", "top"))).alias("m"))
    return m.select(F.explode("m").alias("event_type", "top"))


@query("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, d):
    return ev(spark, d).select("event_id", F.from_json("props", "k bigint").getField("k").alias("k"))


@query("fn_event_id", "SELECT event_id, concat(user_id % 8, ':', event_id) AS id, string_split(concat(user_id % 8, ':', event_id), ':')[2] AS tail FROM events")
def _(spark, d):
    key = F.concat((F.col("user_id") % 8).cast("string"), F.lit(":"), F.col("event_id").cast("string"))
    return ev(spark, d).select("event_id", key.alias("id"), F.split(key, ":")[1].alias("tail"))


JOURNEY = """
WITH c AS (SELECT user_id, count(*) AS clicks FROM events WHERE event_type = 'click' GROUP BY user_id),
v AS (SELECT user_id, count(*) AS views FROM events WHERE event_type = 'view' GROUP BY user_id)
SELECT c.user_id, clicks, views, clicks > (SELECT avg(clicks) FROM c) AS busy
FROM c LEFT JOIN v ON c.user_id = v.user_id WHERE c.user_id IN (SELECT c_custkey FROM customer) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c.user_id)
"""


@query("sql_journey", JOURNEY)
def _(spark, d):
    frames = {t: table(spark, d, t) for t in ("events", "customer", "orders")}
    sql = JOURNEY
    for t in frames:
        sql = sql.replace(f"FROM {t} ", f"FROM {{{t}}} ").replace(f"FROM {t})", f"FROM {{{t}}})")
    return spark.sql(sql, **frames)
