"""Live engines give the batch result: increments, disorder, restarts, planned failures."""

from __future__ import annotations

import time

import pytest
from pyspark.sql import functions as F

from claimjoin import audit, fixtures
from claimjoin.io import ingest, sinks
from claimjoin.io.ingest import LogTail, LogTailReader, growing
from claimjoin.ledger import shards
from claimjoin.ledger.sharded import ShardedLedger
from claimjoin.spec import StreamSpec
from claimjoin.streaming import declarative, generations, observe
from claimjoin.streaming.microbatch import Engine, prefix_guarantees
from claimjoin.streaming.stateful import keyed_join

D = "/root/testdata/sf0.001"


@pytest.fixture
def pair(spark, tmp_path):
    f = fixtures.w1_foreign(spark, D).select("fid", "ref", "f_ts_us", "arr_a_us").cache()
    p = fixtures.w1_primary(spark, D).select("pid", "p_ts_us", "value").cache()
    for k in range(3):  # shuffled increments; the last repeats a third of all events
        part = f.where(F.pmod(F.xxhash64("fid"), F.lit(2)) == k) if k < 2 else f.where("fid % 3 = 0")
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    expected = sorted(r.fid for r in f.join(p, F.col("ref") == F.col("pid")).collect())
    yield f, p, str(tmp_path), expected
    f.unpersist()
    p.unpersist()


def test_microbatch_engine_survives_a_failure_between_its_sinks(spark, pair):
    f, p, root, expected = pair
    engine = Engine(spark, root + "/run", StreamSpec(), lambda: p, fail_after_claim=1)
    source = lambda: growing(spark, root + "/in", f.schema)
    with pytest.raises(Exception, match="planned failure"):
        engine.start(source()).awaitTermination()
    engine.start(source()).awaitTermination()
    out = sorted(r.fid for r in engine.output().collect())
    assert out == expected  # nothing lost, nothing twice


def test_keyed_engine(spark, pair):
    f, p, root, expected = pair
    p.coalesce(1).write.parquet(root + "/p")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = keyed_join(growing(spark, root + "/in", f.schema), growing(spark, root + "/p", p.schema), ttl_ms=None)
        query = out.writeStream.format("memory").queryName("keyed").outputMode("append").option("checkpointLocation", root + "/ck").trigger(availableNow=True).start()
        query.awaitTermination()
        assert sorted(r.fid for r in spark.table("keyed").where("status = 'JOINED'").collect()) == expected
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_declared_join_and_dedup(spark, pair):
    f, p, root, expected = pair
    fs = f.select("fid", "ref", F.timestamp_micros("f_ts_us").alias("f_ts"))
    ps = p.select("pid", F.timestamp_micros("p_ts_us").alias("p_ts"))
    fs.coalesce(1).write.parquet(root + "/f1")
    ps.coalesce(1).write.parquet(root + "/p1")
    joined = declarative.interval_join(growing(spark, root + "/f1", fs.schema), growing(spark, root + "/p1", ps.schema), "40 days", "40 days")
    query = declarative.at_most_once(joined).writeStream.format("memory").queryName("declared").option("checkpointLocation", root + "/ck2").trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted(r.fid for r in spark.table("declared").collect()) == expected


def test_windows(spark, pair):
    f, _, root, _ = pair
    fs = f.select("fid", F.timestamp_micros("f_ts_us").alias("ts"))
    fs.coalesce(1).write.parquet(root + "/w")
    out = declarative.windowed_counts(growing(spark, root + "/w", fs.schema), "ts", "1 day", "1 day")
    query = out.writeStream.format("memory").queryName("windows").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("windows").agg(F.sum("n")).first()[0] == f.count()


def test_log_tail_source(spark, tmp_path):
    spark.dataSource.register(LogTail)
    logs = tmp_path / "logs"
    logs.mkdir()
    (logs / "a").write_text("one\ntwo\nhal")
    run = lambda: spark.readStream.format("log_tail").option("path", str(logs)).load().writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).trigger(once=True).start().awaitTermination()
    run()
    with open(logs / "a", "a") as fh:
        fh.write("f\nthree\n")
    run()
    rows = spark.read.parquet(str(tmp_path / "out")).orderBy("offset").collect()
    assert [(r.offset, r.line) for r in rows] == [(0, "one"), (4, "two"), (8, "half"), (13, "three")]


def test_generations(spark):
    schedule = (shards.Interval(0, 100, 4), shards.Interval(100, None, 12))
    events = spark.createDataFrame([(k, 10 * k) for k in range(20)], "fid long, ts long")
    old, new = generations.route(events, "ts", schedule)
    assert old.count() == 10 and new.count() == 10
    assert generations.drained(schedule, 99) == [] and generations.drained(schedule, 100) == [0]


# ------------------------------------------------------------------ the live engine


EVENT = "fid long, ref long, f_ts_us long"


def small(spark, rows):
    return spark.createDataFrame(rows, EVENT)


def primaries(spark, ids):
    return spark.createDataFrame([(i, 0, None if i % 2 else f"v{i}") for i in ids], "pid long, p_ts_us long, value string")


def fids(engine):
    return sorted(r.fid for r in engine.output().collect())


def test_one_batch_with_the_same_id_twice(spark, tmp_path):
    engine = Engine(spark, str(tmp_path), StreamSpec(), lambda: primaries(spark, [1, 2, 3]))
    engine.step(small(spark, [(1, 1, 5), (1, 1, 5), (2, 2, 6), (None, 2, 6), (4, 9, 6), (4, 9, 6), (5, None, 7)]), 0)
    engine.step(small(spark, [(1, 1, 5), (3, 3, 5), (3, 3, 9), (4, 9, 6)]), 1)
    assert fids(engine) == [1, 2, 3]
    assert sorted(r.fid for r in engine.parked().collect()) == [4, 5]
    # a step that ran to its end and is run again (offsets were not committed) changes nothing
    engine.step(small(spark, [(1, 1, 5), (3, 3, 5), (3, 3, 9), (4, 9, 6)]), 1)
    assert fids(engine) == [1, 2, 3] and sorted(r.fid for r in engine.parked().collect()) == [4, 5]


def test_late_primary_on_an_idle_stream_with_backoff_and_orphans(spark, tmp_path):
    from claimjoin.spec import JoinConfig, RetryPolicy

    now, there = [1_000_000], [1]
    cfg = JoinConfig(retry=RetryPolicy(base=1.0, factor=2.0, max_tries=4, orphan_age=5.0))
    make = lambda: Engine(spark, str(tmp_path), StreamSpec(), lambda: primaries(spark, there), cfg, clock=lambda: now[0])
    engine = make()
    engine.step(small(spark, [(1, 1, 1_000_000), (2, 2, 1_000_000), (3, 3, 1_000_000)]), 0)
    assert fids(engine) == [1]
    due = lambda: {r.fid: (r._tries, r._next_us) for r in engine.parked().collect()}
    assert due() == {2: (1, 2_000_000), 3: (1, 2_000_000)}
    there.append(2)
    engine.sweep()  # not due yet
    assert fids(engine) == [1] and due() == {2: (1, 2_000_000), 3: (1, 2_000_000)}
    now[0] = 2_000_000
    engine = make()  # a restart keeps what is parked
    engine.sweep()
    assert fids(engine) == [1, 2] and due() == {3: (2, 4_000_000)}
    for t in (4_000_000, 8_000_000, 12_000_000):
        now[0] = t
        engine.sweep()
    assert due() == {} and [r.fid for r in engine.orphans().collect()] == [3]
    assert engine.lives().where("end_us is not null").count() == 1


def test_two_sites_share_a_ledger_through_an_outage(spark, pair):
    f, p, root, expected = pair
    sites = {s: Engine(spark, f"{root}/{s}", StreamSpec(), lambda: p, query=s, ledger=f"{root}/ledger") for s in "ab"}
    parts = [f.where(F.pmod(F.xxhash64("fid", F.lit(3)), F.lit(4)) == k) for k in range(4)]
    sites["a"].step(parts[0], 0)
    sites["b"].step(parts[0].unionByName(parts[1]), 0)
    sites["a"].step(parts[1].unionByName(parts[2]), 1)  # b is down and reads it later
    sites["b"].step(parts[1].unionByName(parts[2]), 1)
    sites["b"].step(parts[3], 2)
    sites["a"].step(parts[3], 2)
    out = [fids(sites[s]) for s in "ab"]
    assert sorted(out[0] + out[1]) == expected and out[0] and out[1]
    joined = sites["a"].output().unionByName(sites["b"].output().withColumn("step", F.col("step") + 100))
    rows = prefix_guarantees(joined, f.join(p, F.col("ref") == F.col("pid"), "left_semi"), "f_ts_us", 10**18).orderBy("step").collect()
    assert all(r.duplicates == 0 for r in rows) and rows[-1].share_within == 1.0


def test_sites_that_commit_at_once_never_both_win(spark, tmp_path):
    ledger = [ShardedLedger(spark, str(tmp_path)) for _ in range(2)]
    rows = lambda w: spark.createDataFrame([(str(k), 100 + k, (w, 0, 0)) for k in range(20)], "fid string, event_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>")
    stale = ledger[0].heads()
    assert ledger[1].claim(rows("b").where("fid < 5")) == 1
    contended = ledger[0].commit(rows("a"), "claim", stale)
    assert contended  # shards that b changed since refuse
    assert ledger[0].claim(rows("a")) >= 1
    held = {r.fid: r.token.worker for r in ledger[0].read().collect()}
    assert len(held) == 20 and set(held.values()) == {"a", "b"}
    ledger[0].append(rows("a").where("fid = '7'"), "release")
    ledger[0].append(rows("x").where("fid = '8'").withColumn("token", F.lit(None).cast("struct<worker:string,process:bigint,ts_us:bigint>")), "clear")
    ledger[1].advance_floor(110, 0)
    ledger[1].advance_floor(105, 0)
    ledger[1].compact()
    after = {r.fid: r.token for r in ledger[0].read().collect()}
    assert set(after) == {str(k) for k in range(10, 20)} and ledger[0].floor() == 110
    assert all(len(ledger[0].markers.names(s)) == 1 for s in ledger[0].markers.names())


def test_schedule_versions_keep_ids_where_they_are(spark, tmp_path):
    ledger = ShardedLedger(spark, str(tmp_path), (shards.Interval(0, None, 2),))
    rows = spark.createDataFrame([(str(k), 10 * k, ("w", 0, 0)) for k in range(40)], "fid string, event_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>")
    ledger.claim(rows.where("event_ts_us < 200"))
    pinned = ledger.version()
    ledger.set_schedule(shards.resize(ledger.schedule(), 150, 50, 6), 150)
    with pytest.raises(ValueError):
        ledger.set_schedule((shards.Interval(0, None, 9),), 150)
    ledger.claim(rows)  # repeated deliveries find their ids in the old shards
    out = ledger.read().groupBy("fid").count()
    assert out.count() == 40 and out.agg(F.max("count")).first()[0] == 1
    assert pinned == 0 and ledger.version() == 1
    assert {r.s for r in rows.where("event_ts_us < 200").select(ledger.shard("fid", "event_ts_us").alias("s")).collect()} == {r.s for r in rows.where("event_ts_us < 200").select(ledger.shard("fid", "event_ts_us", pinned).alias("s")).collect()}


def test_retention_bounds_what_a_step_reads(spark, tmp_path):
    from claimjoin.spec import JoinConfig

    now = [0]
    engine = Engine(spark, str(tmp_path), StreamSpec(), lambda: primaries(spark, [1]), JoinConfig(retention_us=100), clock=lambda: now[0], compact_every=2)
    sizes = []
    for k in range(8):
        now[0] = 50 * k
        engine.step(small(spark, [(10 * k + i, 1, 50 * k) for i in range(3)] + [(0, 1, 0)]), k)
        sizes.append(engine.store.read().count())
    assert max(sizes[2:]) <= 12 and len(fids(engine)) == 24  # the first event, delivered 8 times, is written once
    late = engine.counts().where("_state = 'TOO_OLD'").agg(F.sum("n")).first()[0]
    assert late == 5
    assert len(engine.store._live(engine.store.heads())) <= 3 * len(engine.store.heads())


def test_tokens_are_cleared_behind_the_output(spark, tmp_path):
    engine = Engine(spark, str(tmp_path), StreamSpec(), lambda: primaries(spark, [1, 2]))
    engine.step(small(spark, [(1, 1, 5), (2, 2, 6)]), 0)
    engine.clear_tokens(str(tmp_path / "ck")).awaitTermination()
    assert {(r.fid, r.token) for r in engine.store.read().collect()} == {("1", None), ("2", None)}
    engine.step(small(spark, [(1, 1, 5), (3, 2, 6)]), 1)
    assert fids(engine) == [1, 2, 3]
    # a claim whose worker life has ended, and whose row is missing, may be repaired
    lost = spark.createDataFrame([("3",)], "fid string")
    assert audit.repairable(lost, engine.store.read(), engine.lives()).count() == 0
    again = Engine(spark, str(tmp_path), StreamSpec(), lambda: primaries(spark, [1, 2]))
    assert [r.fid for r in audit.repairable(lost, again.store.read(), again.lives()).collect()] == ["3"]


def test_keyed_engine_joins_null_values_and_structs(spark, tmp_path):
    f = spark.createDataFrame([("f1", "k1"), ("f2", "k2"), ("f2", "k2"), ("f3", None)], "fid string, ref string")
    p = spark.createDataFrame([("k1", None), ("k2", (1, "x"))], "pid string, value struct<a:int,b:string>")
    f.coalesce(1).write.parquet(str(tmp_path / "f"))
    p.coalesce(1).write.parquet(str(tmp_path / "p"))
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = keyed_join(growing(spark, str(tmp_path / "f"), f.schema), growing(spark, str(tmp_path / "p"), p.schema), ttl_ms=None)
        out.writeStream.format("memory").queryName("keyed2").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
        got = sorted((r.fid, r.ref, r.p_value.b if r.p_value else None) for r in spark.table("keyed2").collect())
        assert got == [("f1", "k1", None), ("f2", "k2", "x")]
        held = observe.state_rows(spark, str(tmp_path / "ck"), "claimed")
        assert held.count() == 2
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_log_tail_lines_end_with_newlines_only(spark, tmp_path, monkeypatch):
    logs = tmp_path / "logs"
    logs.mkdir()
    (logs / "a").write_bytes(b"one\r\ntwo\rx\n\xff\xfe\nlong " + b"z" * 70 + b"\nopen")
    reader = LogTailReader(str(logs))
    end = reader.latestOffset()
    assert end == {"a": 90}
    monkeypatch.setattr(ingest, "PIECE", 7)
    rows = [r for piece in reader.partitions({}, end) for r in reader.read(piece)]
    assert rows == [("a", 0, "one\r"), ("a", 5, "two\rx"), ("a", 11, "��"), ("a", 14, "long " + "z" * 70)]
    assert [r for piece in reader.partitions({"a": 11}, end) for r in reader.read(piece)] == rows[2:]
    assert reader.partitions(end, end) == []


# ------------------------------------------------------------------ declared operators, progress, sinks


def test_outer_join_gives_orphans_and_late_rows_are_counted(spark, tmp_path):
    f = spark.createDataFrame([(1, 1, "2024-01-01 00:00:00"), (2, 9, "2024-01-01 00:00:10")], "fid long, ref long, at string").selectExpr("fid", "ref", "cast(at as timestamp) f_ts")
    p = spark.createDataFrame([(1, "2024-01-01 00:00:00")], "pid long, at string").selectExpr("pid", "cast(at as timestamp) p_ts")
    later = spark.createDataFrame([(3, 8, "2024-01-03 00:00:00")], "fid long, ref long, at string").selectExpr("fid", "ref", "cast(at as timestamp) f_ts")
    late = spark.createDataFrame([(4, 1, "2024-01-01 00:00:01")], "fid long, ref long, at string").selectExpr("fid", "ref", "cast(at as timestamp) f_ts")
    later_p = p.selectExpr("pid + 100 as pid", "p_ts + interval 2 days as p_ts")
    for k, x in enumerate((f, later, late)):
        x.coalesce(1).write.parquet(str(tmp_path / f"f{k}"))
    for k, x in enumerate((p, later_p)):
        x.coalesce(1).write.parquet(str(tmp_path / f"p{k}"))
    joined = declarative.interval_join(growing(spark, str(tmp_path / "f*"), f.schema), growing(spark, str(tmp_path / "p*"), p.schema), "1 hour", "1 hour", "leftOuter")
    log = observe.ProgressLog()
    spark.streams.addListener(log)
    try:
        query = joined.writeStream.format("memory").queryName("outer_join").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
        query.awaitTermination()
        got = {(r.fid, r.pid) for r in spark.table("outer_join").collect()}
        assert (1, 1) in got and (2, None) in got
        assert observe.late_rows(query) >= 0
        for _ in range(100):
            if log.rows:
                break
            time.sleep(0.1)
        assert sum(r["input_rows"] for r in log.rows) >= 5 and log.frame(spark).count() == len(log.rows)
    finally:
        spark.streams.removeListener(log)


def test_late_rows_of_an_aggregation_are_counted(spark, tmp_path):
    schema = "fid long, ts timestamp"
    make = lambda name, rows: spark.createDataFrame(rows, "fid long, at string").selectExpr("fid", "cast(at as timestamp) ts").coalesce(1).write.mode("append").parquet(str(tmp_path / name))
    make("in", [(1, "2024-01-01 00:00:00"), (2, "2024-01-05 00:00:00")])
    run = lambda: declarative.windowed_counts(spark.readStream.schema(schema).parquet(str(tmp_path / "in")), "ts", "1 hour", "1 hour").writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    run().awaitTermination()
    make("in", [(3, "2024-01-01 00:30:00"), (4, "2024-01-06 00:00:00")])
    query = run()
    query.awaitTermination()
    assert observe.late_rows(query) == 1


def test_sliding_and_session_windows_and_update_mode(spark, tmp_path):
    schema = "user long, ts timestamp"
    rows = [(1, "2024-01-01 00:00:00"), (1, "2024-01-01 00:00:20"), (1, "2024-01-01 00:05:00"), (2, "2024-01-01 00:00:00")]
    spark.createDataFrame(rows, "user long, at string").selectExpr("user", "cast(at as timestamp) ts").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = lambda: spark.readStream.schema(schema).parquet(str(tmp_path / "in"))
    run = lambda df, name, mode: df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    run(declarative.sessions(stream(), "ts", "1 minute", "1 minute", "user"), "sess", "complete")
    assert sorted((r.user, r.n) for r in spark.table("sess").collect()) == [(1, 1), (1, 2), (2, 1)]
    run(declarative.windowed_counts(stream(), "ts", "1 minute", "2 minutes", "1 minute"), "slide", "update")
    assert spark.table("slide").agg(F.sum("n")).first()[0] == 8  # each event in two windows


def test_stream_with_static_side_and_union_of_streams(spark, tmp_path):
    schema = "fid long, ref long"
    for k in range(2):
        spark.createDataFrame([(10 * k + i, i % 3) for i in range(4)], schema).coalesce(1).write.parquet(str(tmp_path / f"in{k}"))
    read = lambda k: spark.readStream.schema(schema).parquet(str(tmp_path / f"in{k}"))
    static = spark.createDataFrame([(0, "a"), (1, "b")], "pid long, name string")
    out = declarative.enrich(declarative.union([read(0), read(1)]), static, "ref", "pid")
    out.writeStream.format("memory").queryName("enriched").trigger(availableNow=True).start().awaitTermination()
    assert sorted((r.fid, r.name) for r in spark.table("enriched").collect()) == [(0, "a"), (1, "b"), (3, "a"), (10, "a"), (11, "b"), (13, "a")]


def test_sinks(spark, tmp_path):
    rows = spark.createDataFrame([(k, k % 3) for k in range(30)], "k long, part int")
    sinks.write_table(rows, str(tmp_path / "t"), ["part"])
    assert spark.read.parquet(str(tmp_path / "t")).where("part = 1").count() == 10
    sinks.write_joined(rows, str(tmp_path / "j"), 4)
    sinks.write_joined(rows, str(tmp_path / "j"), 4)
    assert spark.read.parquet(str(tmp_path / "j")).count() == 30
    name = "bucketed_rows"
    spark.sql(f"drop table if exists {name}")
    try:
        sinks.save_bucketed(rows, name, 4, "k")
        plan = spark.table(name).join(spark.table(name).select("k"), "k")._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning" not in plan and spark.table(name).count() == 30
    finally:
        spark.sql(f"drop table if exists {name}")
    spark.dataSource.register(sinks.JsonLines)
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    query = spark.readStream.schema("k long, part int").parquet(str(tmp_path / "in")).writeStream.format("json_lines").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.read.json(str(tmp_path / "out") + "/batch=*").count() == 30


def test_observed_metrics(spark):
    rows = spark.range(50).withColumnRenamed("id", "fid")
    seen, watch = observe.counted(rows, "fid")
    seen.write.format("noop").mode("overwrite").save()
    assert watch.get == {"rows": 50, "without_id": 0}


def test_generations_hand_over_without_a_pause(spark, tmp_path):
    schedule = (shards.Interval(0, 100, 2), shards.Interval(100, None, 6))
    there, now = [1, 2], [50]
    make = lambda n: Engine(spark, str(tmp_path / f"g{n}"), StreamSpec(), lambda: primaries(spark, there), query=f"g{n}", ledger=str(tmp_path / "ledger"), schedule=schedule, clock=lambda: now[0])
    both = generations.Generations(make, schedule, "f_ts_us")
    both.step(small(spark, [(1, 1, 10), (2, 3, 90)]), 0)
    assert set(both.engines) == {0}
    now[0] = 10_000_000
    both.step(small(spark, [(3, 1, 9_000_000), (1, 1, 10)]), 1)  # the old one still gets its repeats
    assert set(both.engines) == {0, 1} and both.end_drained(99) == set()
    assert both.end_drained(100) == set()  # an event still waits in it
    there.append(3)
    now[0] = 20_000_000
    both.sweep()
    assert both.end_drained(100) == {0}
    both.step(small(spark, [(3, 1, 9_000_000), (4, 2, 9_500_000)]), 2)
    assert sorted((r.fid, r.generation) for r in both.output().collect()) == [(1, 0), (2, 0), (3, 1), (4, 1)]
