"""Worked examples, brute-force loops and invariants."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from claimjoin import catalog_queries as q
from claimjoin import fixtures, ids, measures
from claimjoin.feeder import files, retry, throttle
from claimjoin.hashing import ring, stable_hash_value
from claimjoin.ledger import claims, consensus, groupcommit, shards
from claimjoin.ledger.store import LedgerStore
from claimjoin.lookup import cache, native, sparse
from claimjoin.pairing import hooks, join, losses
from claimjoin.spec import RetryPolicy, StreamSpec

D = "/root/testdata/sf0.001"


def test_resize_example():
    old = (shards.Interval(0, None, 100),)
    new = shards.resize(old, now=5000, skew=200, n_shards=120)
    assert new == (shards.Interval(0, 5200, 100), shards.Interval(5200, None, 120))
    assert shards.resize(old, 5000, 200, 120, strict=True)[1].start == 5201
    assert shards.resize(new, 9000, 200, 60)[-1] == shards.Interval(9200, None, 60)
    with pytest.raises(ValueError):
        shards.resize(new, 4900, 200, 10)
    with pytest.raises(ValueError):
        shards.validate((shards.Interval(0, 10, 1), shards.Interval(11, None, 1)))
    with pytest.raises(ValueError):
        shards.validate((shards.Interval(0, None, 7),), old, now=5000)


def test_group_commit_example_and_split():
    assert [(s, e, k) for s, e, k, _ in groupcommit.simulate([0, 10, 20, 150, 400], 100)] == [(0, 100, 1), (100, 200, 2), (200, 300, 1), (400, 500, 1)]
    rng = random.Random(1)
    for _ in range(300):
        arrivals = sorted(rng.randint(0, 3000) for _ in range(rng.randint(1, 25)))
        pieces, part = [], []
        for a in arrivals:
            if part and a - part[-1] >= 200:
                pieces.append(part)
                part = []
            part.append(a)
        pieces.append(part)
        assert [b for p in pieces for b in groupcommit.simulate(p, 100)] == groupcommit.simulate(arrivals, 100)


def test_group_commit_frame_equals_simulation(spark):
    rows = q.fixtures.w11_requests(spark, D).collect()
    for cap in (None, 4):
        got = {}
        for r in groupcommit.exact(spark.createDataFrame(rows), 100_000, cap).collect():
            got.setdefault(r.shard, []).append((r.start_us, r.done_us, r.n_requests, r.wait_us))
        for s in range(4):
            assert sorted(got[s]) == groupcommit.simulate(sorted(r.arrival_us for r in rows if r.shard == s), 100_000, cap)


def test_retry_example_and_loop(spark):
    assert RetryPolicy(max_tries=5).offsets_us() == [0, 1_000_000, 3_000_000, 7_000_000, 15_000_000]
    assert RetryPolicy(cap=2.0, max_tries=5).offsets_us() == [0, 1_000_000, 3_000_000, 5_000_000, 7_000_000]
    policy = RetryPolicy(max_tries=6)
    rows = [(k, 1000 * k, 1000 * k + d) for k, d in enumerate([-5, 0, 1, 5_000_000, 31_000_000, 99_000_000])]
    out = retry.attempts(spark.createDataFrame(rows, "fid long, a long, p long"), "a", "p", policy).collect()
    for r in out:
        tries = [r.a + o for o in policy.offsets_us() if r.a + o >= r.p]
        assert r.try_us == (tries[0] if tries else None)


def test_claims_small_cases(spark):
    schema = "fid string, event_ts_us long, request_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>"
    t = lambda w: (w, 1, 1)
    rows = [("a", 50, 1, t("x")), ("a", 50, 2, t("y")), ("b", 50, 1, t("x")), ("b", 50, 3, t("x")), ("c", 5, 1, t("x")), ("d", 50, 1, t("x")), ("e", 50, 1, t("z")), (None, 50, 1, t("x"))]
    ledger = spark.createDataFrame([("d", 50, t("x")), ("e", 50, t("x")), ("f", 50, None)], "fid string, event_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>")
    out = claims.claim(spark.createDataFrame(rows, schema), ledger, 10)
    got = {(r.fid, r.request_ts_us, r.token.worker): r.verdict for r in out.collect()}
    assert got == {("a", 1, "x"): "WON", ("a", 2, "y"): "TAKEN", ("b", 1, "x"): "WON", ("b", 3, "x"): "WON_RETRY", ("c", 1, "x"): "TOO_OLD", ("d", 1, "x"): "WON_RETRY", ("e", 1, "z"): "TAKEN", (None, 1, "x"): "BAD_ID"}
    assert {r.fid for r in claims.new_entries(out).collect()} == {"a", "b"}
    # what expiry drops is exactly what is refused from then on
    assert claims.expire(ledger, 51).count() == 0


def test_store_commits_releases_and_compacts(spark, tmp_path):
    store = LedgerStore(spark, str(tmp_path / "ledger"))
    entry = lambda *names: spark.createDataFrame([(x, k, ("w", 1, 1)) for k, x in enumerate(names)], "fid string, event_ts_us long, token struct<worker:string,process:bigint,ts_us:bigint>")
    now = lambda: {r.fid for r in store.read().collect()}
    store.commit(0, entry("a", "b", "c"))
    store.commit(1, entry("d"))
    store.commit(1, entry("d"))
    assert now() == {"a", "b", "c", "d"}
    store.release(2, entry("b"))
    assert now() == {"a", "c", "d"}
    store.commit(3, entry("b"))
    assert now() == {"a", "b", "c", "d"}
    store.compact(4, floor_us=1)
    assert now() == {"c"} and store.committed() == [4]


def test_monotone_clock(spark):
    rows = spark.createDataFrame([(1, k, t) for k, t in enumerate([5, 5, 4, 9])], "p int, k int, t long")
    assert [r.mono_ts for r in ids.monotone_ts(rows, ["p"], "t", ["k"]).orderBy("k").collect()] == [5, 6, 7, 9]
    bad = spark.createDataFrame([("x:y",)], "id string").select(ids.parse_event_id("id").alias("x")).first().x
    assert bad.server == "x" and bad.process is None and bad.ts_us is None


def test_lru_and_admission_loops(spark):
    assert cache.lru_trace([(0, 0, 1), (1, 0, 2), (2, 1, 1), (3, 0, 3), (4, 1, 2), (5, 1, 1)], 2) == [True, False, True]
    assert throttle.admitted([0, 1, 2, 10, 11], 2, 10) == [True, True, False, True, True]
    p, look = fixtures.w1_primary(spark, D), q._lookups(spark, D)
    hits = {r.fid: r.hit for r in cache.lru(p, look, q.ring_node(), 10_000).collect()}
    assert all(hits.values())  # a cache that holds all never misses


def test_cap_bounds_a_crash(spark):
    rows = fixtures.w11_requests(spark, D).withColumnRenamed("shard", "worker")
    paced = throttle.cap_outstanding(rows, 4, 100_000).withColumn("end_us", F.col("release_us") + 100_000)
    worst = throttle.in_flight(paced, ["worker"], "release_us", "end_us").agg(F.max("n")).first()[0]
    assert worst <= 4


def test_consensus(spark):
    assert consensus.quorum_spans(consensus.FIVE, 3) == 2
    out = consensus.under_outages(consensus.topology(spark), consensus.outage_sets(spark), 3).collect()
    assert all(r.available for r in out)
    log = q._command_log(spark, D)
    whole = consensus.digest(consensus.replay(log)).first()
    assert consensus.digest(consensus.replay(log.orderBy(F.desc("seq")))).first() == whole
    terms = spark.createDataFrame([(0, 1), (10, 2)], "from_us long, term int")
    cmds = spark.createDataFrame([(1, 5, 1), (2, 12, 1), (3, 15, 2)], "seq int, at_us long, term int")
    assert [r.seq for r in consensus.stale(cmds, terms).collect()] == [2]


def test_ring_moves_few_keys():
    points = {k: ring([f"c{i}" for i in range(k)]) for k in (5, 6)}
    owner = lambda k, x: next((n for p, n in points[k] if p >= x), points[k][0][1])
    xs = [stable_hash_value(None, i) for i in range(2000)]
    moved = [x for x in xs if owner(5, x) != owner(6, x)]
    assert all(owner(6, x) == "c5" for x in moved) and len(moved) < 0.45 * len(xs)


def test_contrasts(spark):
    """Directions and magnitudes that the methods are about."""
    loss = q.QUERIES["p7_losses"](spark, "/root/testdata/sf0.01").first()
    assert loss.lost_plain >= 20 * max(1, loss.lost_token)
    on, off = q.QUERIES["m6_redundant"](spark, D).first(), q.QUERIES["b10_no_precheck"](spark, D).first()
    assert on.redundant < 0.05 * on.joined and off.redundant == off.joined
    assert q.QUERIES["s7_naive_resize"](spark, D).first().moved > 0
    size = {(r.at_us, r.shard): r.entries for r in q.QUERIES["s9_converge"](spark, "/root/testdata/sf0.01").collect()}
    day = lambda k: q.DAY0 + k * q.DAY_US
    assert abs(size[day(17), 0] / size[day(13), 0] - 1 / 3) < 0.1 and (day(13), 11) not in size
    b3 = sorted((r.width_us, r.kept) for r in q.QUERIES["b3_window"](spark, D).collect())
    assert [k for _, k in b3] == sorted(k for _, k in b3) and b3[-1][1] < q.QUERIES["b3_window"](spark, D).first().pairs
    drain = {r.prechecked: r.drain_us for r in q.QUERIES["o3_catchup"](spark, D).collect()}
    assert drain[True] < drain[False] / 5


def test_hooks_and_verdicts(spark):
    f = spark.createDataFrame([(1, 10, 0, 5), (2, 11, 0, 6), (3, None, 0, 7)], "fid long, ref long, f_ts_us long, v int")
    p = spark.createDataFrame([(10, 0, "a"), (11, 0, "b")], "pid long, p_ts_us long, name string")
    one = join.join_events(f, p, StreamSpec(), hooks.Chain([hooks.Combine("p_"), hooks.PandasHook(lambda x: x.assign(v=x["v"] * 2)[["fid", "v", "p_name"]], "fid long, v int, p_name string")]))
    assert sorted(tuple(r) for r in one.collect()) == [(1, 10, "a"), (2, 12, "b")]
    skipped = join.join_events(f, p, StreamSpec(), hooks.SkipIf(F.col("primary.name") == "a"))
    assert [r.fid for r in skipped.collect()] == [2]
    with pytest.raises(ValueError):
        join.join_events(f.drop("ref"), p, StreamSpec())
    sent = losses.claim_retries(f.withColumn("t", F.lit(5).cast("long")), "t", 10, 3)
    assert sent.count() == 9


def test_files(spark, tmp_path):
    (tmp_path / "a.log").write_bytes(b"x" * 25)
    (tmp_path / "b.log").write_bytes(b"y" * 10)
    work = files.scan(spark, str(tmp_path))
    pieces = sorted((r.start, r.end) for r in files.split(work, 10).where("path like '%a.log'").collect())
    assert pieces == [(0, 10), (10, 20), (20, 25)]
    state = spark.createDataFrame(files.advance(None, work).collect(), "path string, next_offset long")
    assert files.scan(spark, str(tmp_path), state).count() == 0
    (tmp_path / "b.log").write_bytes(b"y" * 14)
    grown = files.scan(spark, str(tmp_path), state).collect()
    assert [(r.next_offset, r.size) for r in grown] == [(10, 14)]


def test_sparse_entries_bound_the_read(spark):
    log = fixtures.w17_log(spark, "/root/testdata/sf0.01")
    w, m = 6 * 3_600_000_000, 1024
    out = sparse.fetch(log, sparse.locate(sparse.build(log, w, m), q._refs(spark, "/root/testdata/sf0.01"), w)).where("found_pid = ref")
    most = out.agg(F.max("bytes_read"), F.min("bytes_read"), F.count("*")).first()
    assert 0 < most[1] and most[0] < m + 200 and most[2] == 1855


def test_native_lookup_prunes(spark, tmp_path):
    p = fixtures.w1_primary(spark, D)
    native.write_primary(p, str(tmp_path / "p"))
    refs = p.where("pid % 7 = 0").select(F.col("pid").alias("ref"), F.col("p_ts_us").alias("ref_ts_us"))
    refs.write.parquet(str(tmp_path / "r"))
    found = native.pruned_lookup(spark.read.parquet(str(tmp_path / "r")).where("ref < 500"), spark.read.parquet(str(tmp_path / "p")))
    assert found.count() == p.where("pid % 7 = 0 and pid < 500").count()


def test_plans(spark):
    plan = q.QUERIES["cl2_claim_w2d"](spark, D)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    plan = q.QUERIES["j1_join_w2"](spark, D)._jdf.queryExecution().executedPlan().toString()
    assert "o_totalprice" not in plan.split("ReadSchema")[-1]


def test_table_functions(spark):
    from claimjoin.functions import udtf

    spark.udtf.register("attempt_times", udtf.AttemptTimes)
    spark.udtf.register("parse_event_id_rows", udtf.ParseEventId)
    assert [tuple(r) for r in spark.sql("select * from attempt_times(1.0D, 2.0D, 4)").collect()] == [(0, 0), (1, 1_000_000), (2, 3_000_000), (3, 7_000_000)]
    rows = spark.sql("select i.n, p.* from values (1, 's:00002:5'), (2, 'bad'), (3, 'a:b:c'), (4, null), (5, 'x:1:') as i(n, id), lateral parse_event_id_rows(i.id) p").collect()
    assert [tuple(r) for r in rows] == [(1, "s", 2, 5)]


def test_capped_commits_and_admission_in_pieces(spark):
    rng = random.Random(17)
    for cap, gap in ((1, 120), (3, 60), (5, 30)):
        at, rows = 0, []
        for k in range(400):
            at += 10_000 if k % 100 == 99 else rng.choice([0, 1, 5, gap])
            rows.append((k % 2, at + k, k))
        frame = spark.createDataFrame(rows, "shard long, arrival_us long, fid long")
        got, pieces = {}, set()
        for r in groupcommit.exact(frame, 100, cap).collect():
            got.setdefault(r.shard, []).append((r.start_us, r.done_us, r.n_requests, r.wait_us))
            pieces.add((r.shard, r.piece))
        for s in range(2):
            assert sorted(got[s]) == groupcommit.simulate(sorted(a for x, a, _ in rows if x == s), 100, cap)
        ok = {r.fid: r.ok for r in throttle.admit(frame.withColumnRenamed("shard", "worker"), cap, 100).collect()}
        for s in range(2):
            mine = sorted((a, k) for x, a, k in rows if x == s)
            assert [ok[k] for _, k in mine] == throttle.admitted([a for a, _ in mine], cap, 100)
    assert len(pieces) > 2  # idle times split the traces


def test_lookup_in_a_log_that_is_nearly_in_order(spark):
    rng = random.Random(23)
    slack, rows = 50, []
    for k in range(300):
        t = 10 * k
        rows.append((k % 2, 0, t, k, rng.randint(1, 9), t + rng.randint(0, slack)))
    log = spark.createDataFrame(rows, "server long, process long, ts_us long, pid long, len long, written_us long")
    found = {r.fid: r.start for r in sparse.locate_unsorted(sparse.build_unsorted(log, "written_us", 100), log.select(F.col("pid").alias("fid"), "server", "process", "ts_us"), slack).collect()}
    for server in range(2):
        offset, starts = 0, 0
        for r in sorted((x for x in rows if x[0] == server), key=lambda x: (x[5], x[3])):
            assert found[r[3]] <= offset  # reading forward from the start meets the record
            starts += found[r[3]] > 0
            offset += r[4]
        assert starts > 100  # and most lookups do not begin at the log's


def test_partitions_are_pruned_for_a_lookup(spark, tmp_path):
    native.write_primary(fixtures.w1_primary(spark, D), str(tmp_path / "p"))
    stored = spark.read.parquet(str(tmp_path / "p"))
    days = [r[0] for r in stored.select("p_date").distinct().orderBy("p_date").collect()]
    refs = fixtures.w1_primary(spark, D).select(F.col("pid").alias("ref"), F.col("p_ts_us").alias("ref_ts_us"), F.date_format(F.timestamp_micros("p_ts_us"), "yyyy-MM-dd").alias("d")).where(F.col("d") == str(days[3])).drop("d")
    refs.write.parquet(str(tmp_path / "r"))
    out = native.pruned_lookup(spark.read.parquet(str(tmp_path / "r")).where("ref >= 0"), stored)
    assert out.count() == refs.count() and "dynamicpruning" in out._jdf.queryExecution().executedPlan().toString()


def test_approximate_latency_is_near_the_exact_one(spark):
    rows = q.with_race(spark, "/root/testdata/sf0.01").select("f_ts_us", "ready_us")
    exact, near = (measures.latency(rows, "f_ts_us", "ready_us", approximate=a).first() for a in (False, True))
    assert near.n == exact.n and abs(near.p50_s - exact.p50_s) < 0.02 * exact.p50_s + 0.01


def test_plans_of_verdicts_and_claims_are_one_pass(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = lambda name: q.QUERIES[name](spark, D)._jdf.queryExecution().executedPlan().toString()
        assert plan("cl2_claim_w2d").count("Exchange hashpartitioning") == 1
        j3 = plan("j3_verdicts")
        assert j3.count("Exchange hashpartitioning") <= 8 and j3.count("FileScan") <= 5
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_no_query_has_a_nested_loop_or_a_single_window(spark):
    for name in ("k3_fifo", "k12_tiered", "m22_hits_vs_traffic", "k11_tradeoff", "m24_bound", "cl2_ties", "j10_pairs"):
        plan = q.QUERIES[name](spark, D)._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan, name
