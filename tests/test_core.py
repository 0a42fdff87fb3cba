"""The technique on hand-made data: worked examples, golden arithmetic, invariants, odd inputs."""

from __future__ import annotations

from collections import OrderedDict

import random

import pytest
from pyspark.sql import functions as F

from copart import conditions, cost, iotrace, joins, meters, placement, plans, queues, registry, scheduler, sizing, sources, storage, verify
from copart.functions import hashing, text
from copart.functions import oid as oids
from copart.model import Operation, TableGroup, validate_single_region
from copart.operators import crawl, hits, links, rank, scores, search
from copart.runner import BulkBuild, HostOrdered, Immediate, PlainShuffle, RegionBatched, SingleRegion, Stored, named, run_chain

GROUP = TableGroup("word", 4)


def test_hash_region_and_oid(spark):
    df = spark.createDataFrame([("a",), ("é",), ("",), (None,)], "k string").select("k", hashing.key_hash("k").alias("h"))
    got = {r.k: r.h for r in df.collect()}
    import hashlib

    assert all(got[k] == int(hashlib.md5(k.encode()).hexdigest()[:8], 16) for k in ("a", "é", "")) and got[None] is None
    for p in (1, 3, 48, 64, 1 << 20):
        rows = spark.createDataFrame([(0,), (1 << 31,), ((1 << 32) - 1,)], "h long").select(hashing.region_of("h", p).alias("r")).collect()
        assert [r.r for r in rows] == [0, p // 2, p - 1]
    row = spark.range(1).select(oids.pack(F.lit(70_000), F.lit(12345)).alias("o")).select("o", oids.region("o").alias("r"), oids.local("o").alias("l")).first()
    assert (row.r, row.l, row.o >> 40) == (70_000, 12345, 70_000)
    with pytest.raises(ValueError):
        hashing.region_of("h", 0)


def test_worked_example(spark):
    """Four pages, six links, one to itself, one repeated: lists by hand, in both directions."""
    pages = spark.createDataFrame([
        (1, "http://a/1", '<a href="/2">x</a><a href="/3">'), (2, "http://a/2", '<a href="/1"><a href="/1">'), (3, "http://a/3", '<a href="/3">'), (4, "http://b/4", '<A class="q" href="http://a/1">'), (5, "http://b/5", None), (6, "http://b/6", "no links <a href=bare>"),
    ], "page_id long, url string, html string")
    names, back, forward = links.build_graph(pages, TableGroup("url", 2))
    known = {r.oid: r.key_text for r in names.collect()}
    lists = {known[r.dst]: [known[m] for m in r.members] for r in links.lists(back, "dst", "src").collect()}
    assert lists == {"http://a/2": ["http://a/1"], "http://a/3": ["http://a/1", "http://a/3"], "http://a/1": ["http://a/2", "http://a/2", "http://b/4"]}
    out = {known[r.src]: [known[m] for m in r.members] for r in links.lists(forward, "src", "dst").collect()}
    assert out == {"http://a/1": ["http://a/2", "http://a/3"], "http://a/2": ["http://a/1"] * 2, "http://a/3": ["http://a/3"], "http://b/4": ["http://a/1"]}
    assert names.filter(oids.region("oid") != F.col("region")).count() == 0 and len(known) == 6


def test_colliding_hashes_are_told_apart(spark):
    group = TableGroup("tight", 2, hash_bits=4)
    batch = spark.createDataFrame([(f"name{k % 50}", k) for k in range(200)], "key string, seq long")
    found = registry.resolve(group, None, batch, "key")
    assert found.new_keys.count() == 50 and found.new_keys.select("oid").distinct().count() == 50
    assert registry.candidates(found.new_keys).count() > 0
    assert found.resolved.count() == 200 and found.resolved.groupBy("key").agg(F.countDistinct("oid").alias("n")).filter("n > 1").count() == 0


def test_ids_do_not_depend_on_batches(spark):
    rows = [(f"w{(k * 7) % 60}", k) for k in range(300)]
    whole = registry.resolve(GROUP, None, spark.createDataFrame(rows, "key string, seq long"), "key").new_keys
    known = registry.empty(spark)
    for cut in (rows[:1], rows[1:120], rows[120:]):
        new = registry.resolve(GROUP, known, spark.createDataFrame(cut, "key string, seq long"), "key").new_keys
        known = known.unionByName(new)
    assert verify.same(whole, known)
    assert registry.resolve(GROUP, known, spark.createDataFrame(rows, "key string, seq long"), "key").new_keys.count() == 0
    one = known.filter("key_text = 'w7'").first()
    assert registry.by_oid(known, F.lit(one.oid)).collect() == [one]
    assert registry.name_of(known, spark.createDataFrame([(one.oid,), (1 << 39,)], "oid long")).filter("key_text is not null").count() == 1


def test_modes_agree(spark):
    docs = spark.createDataFrame([(1, "b a a"), (2, "a c"), (3, ""), (4, None), (5, "a " * 20)], "doc_id long, text string")
    inputs = hits.inputs(text.tokens(docs)).cache()
    base = named(BulkBuild(4).run(GROUP, inputs))
    assert {(r.word, r.doc_id): r.positions for r in base.collect()} == {("b", 1): "0", ("a", 1): "1,2", ("a", 2): "0", ("c", 2): "1", ("a", 5): ",".join(map(str, range(20)))}
    for mode in (Stored(4), Stored(4, max_batch=3), RegionBatched(1), RegionBatched(4), RegionBatched(16), RegionBatched(4, max_batch=2), SingleRegion(), Immediate(4), HostOrdered(), PlainShuffle(4)):
        assert verify.same(base, named(mode.run(GROUP, inputs)))
    a, b = BulkBuild(4).run(GROUP, inputs), RegionBatched(4, max_batch=2).run(GROUP, inputs)
    assert verify.same(a.registry.select("key_text", "oid"), b.registry.select("key_text", "oid")) and b.drains > 1
    with pytest.raises(ValueError):
        Immediate(4, most=2).run(GROUP, inputs)


def test_score_chain(spark):
    docs = spark.createDataFrame([(1, "a b"), (2, "b"), (3, "c")], "doc_id long, text string")
    found, _ = hits.of_documents(docs, GROUP)
    score = spark.createDataFrame([(1, 7), (2, 9)], "doc_id long, score long")
    chained = scores.chain(found, score, 4)
    assert verify.same(chained, scores.direct(found, score).select(*chained.columns))
    assert {r.doc_id: r.score for r in chained.collect()} == {1: 7, 2: 9, 3: -1}
    twice = scores.query(score, scores.query_inputs(found, 4)).withColumn("seq", F.lit(1))
    later = twice.withColumn("score", F.col("score") + 1).withColumn("seq", F.lit(2))
    assert {r.doc_id: r.score for r in scores.fill(found, later.union(twice)).collect()} == {1: 8, 2: 10, 3: 0}


def test_operations_stay_in_one_region(spark):
    groups = {"url": TableGroup("url", 4), "word": GROUP}
    owner = {"hit_lists": "word", "scores": "url"}
    fill = Operation("fill", "word", ("hit_lists",), ("hit_lists",), lambda t, q: ({"hit_lists": scores.fill(t["hit_lists"], q)}, {}))
    ask = Operation("ask", "url", ("scores",), (), lambda t, q: ({}, {"fill": scores.query(t["scores"], q)}), emits=("fill",))
    bad = Operation("both", "url", ("scores", "hit_lists"), ("hit_lists",), lambda t, q: ({}, {}))
    validate_single_region(fill, groups, owner)
    with pytest.raises(ValueError, match="split it"):
        validate_single_region(bad, groups, owner)
    found, _ = hits.of_documents(spark.createDataFrame([(1, "a b")], "doc_id long, text string"), GROUP)
    score = spark.createDataFrame([(1, 5)], "doc_id long, score long")
    out = run_chain([ask, fill], groups, owner, {"hit_lists": found, "scores": score}, {"ask": scores.query_inputs(found, 4)})
    assert {r.score for r in out["hit_lists"].collect()} == {5}
    with pytest.raises(ValueError, match="left"):
        run_chain([ask], groups, owner, {"hit_lists": found, "scores": score}, {"ask": scores.query_inputs(found, 4)})
    sql = Operation.from_sql("count", "word", "t", "SELECT s.k, s.n + coalesce(i.m, 0) AS n FROM {state} s LEFT JOIN (SELECT k, count(*) AS m FROM {inputs} GROUP BY k) i ON s.k = i.k")
    state, inputs = spark.createDataFrame([("x", 1), ("y", 2)], "k string, n long"), spark.createDataFrame([("x",), ("x",)], "k string")
    assert {(r.k, r.n) for r in sql.run({"t": state}, inputs)[0]["t"].collect()} == {("x", 3), ("y", 2)}


def test_golden_arithmetic(spark):
    row = cost.model(cost.frame(spark, [cost.CostParams()])).first()
    assert row.hit_ratio == pytest.approx(0.01) and row.immediate_ms == pytest.approx(26.73) and row.batched_ms == pytest.approx(0.02) and row.speedup > 1300 and row.regions == 100
    assert cost.frame(spark, [cost.CostParams()]).select(cost.break_even_ops().alias("n")).first().n in (24946, 24947)  # 24,946.9
    assert spark.range(5, 6).select(cost.seek_floor(F.col("id")).alias("x")).first().x == pytest.approx(22.2, abs=0.03)
    assert sizing.region_count(10e9, 100e6, 0) == 100 and sizing.region_count(1, 1e9) == 1 and sizing.two_levels(150_000) == (8192, 19)


def test_lru_meter(spark):
    trace = [1, 2, 3, 1, 4, 2, 2, 5, 1, 1, 3, 4, 4, 1, 2, 9, 1, 9, 2, 3]

    def brute(capacity):
        held, misses = [], 0
        for b in trace:
            if b in held:
                held.remove(b)
            else:
                misses += 1
                held = held[-capacity + 1 :] if capacity > 1 else []
            held.append(b)
        return misses

    rows = spark.createDataFrame([("m", 0, k, 0, b) for k, b in enumerate(trace)], "mode string, node int, seq long, slice int, block long")
    got = {r.capacity: r.misses for r in iotrace.lru_misses(rows, [1, 2, 3, 9]).collect()}
    assert got == {c: brute(c) for c in (1, 2, 3, 9)} and got[9] == len(set(trace)) and isinstance(OrderedDict(), dict)
    share = iotrace.seq_share(rows.withColumn("tab", F.lit(0))).first()
    assert (share.n_reads, share.n_seq) == (20, sum(0 <= b - a <= 1 for a, b in zip(trace, trace[1:], strict=False)))


def test_batched_reads_are_sequential_and_hit(spark):
    access = spark.createDataFrame([(k, (((k * 37) % 8) << 40) + (k * 101) % 400) for k in range(4000)], "seq long, oid long")
    rows = iotrace.trace(access, 8, 2, mode="batched").union(iotrace.trace(access, 8, 2, mode="immediate"))
    misses = {(r.mode, r.capacity): r.misses for r in iotrace.lru_misses(rows, [30, 400]).collect()}
    assert misses["batched", 30] * 5 < misses["immediate", 30] and misses["batched", 400] == misses["immediate", 400]
    rng = random.Random(5)  # the accesses above leave every second list alone
    access = spark.createDataFrame([(k, (rng.randrange(8) << 40) + rng.randrange(400)) for k in range(8000)], "seq long, oid long")
    found = iotrace.reads(access, 8, 2, mode="batched").union(iotrace.reads(access, 8, 2, mode="immediate"))
    share = {r.mode: r.pct for r in iotrace.seq_share(found).collect()}
    assert share["batched"] > 90 and share["immediate"] < 10
    n = {r.mode: r["count"] for r in found.groupBy("mode").count().collect()}
    assert n["batched"] < n["immediate"] / 5
    slow = {(r.mode, r.bin_ms): r.pct for r in iotrace.latency_histogram(found).collect()}
    assert slow["batched", 0] > 90 and slow["immediate", 9] > 90


def test_reads_by_hand(spark):
    """One node, two slices; records of 16, lists of 4 and inputs of 64 a block."""
    access = spark.createDataFrame([(1, 5), (2, (1 << 40) + 20), (3, 6), (4, 7), (5, (1 << 40) + 1)], "seq long, oid long")
    rows = lambda mode: [(r.tab, r.slice, r.block) for r in iotrace.reads(access, 2, 1, mode=mode).orderBy("seq").collect()]
    assert rows("batched") == [(0, 0, 0), (1, 0, 0), (2, 0, 1), (0, 1, 0), (0, 1, 1), (1, 1, 0), (2, 1, 0), (2, 1, 5)]
    assert rows("immediate") == [(0, 0, 0), (2, 0, 1), (0, 1, 1), (2, 1, 5), (0, 0, 0), (2, 0, 1), (0, 1, 0), (2, 1, 0)]


def test_lag_over_runs(spark):
    rng = random.Random(3)
    rows = [(k % 3, s, rng.randrange(9)) for k, s in enumerate(sorted(rng.sample(range(1000), 200)))]
    got = iotrace.lagged(spark.createDataFrame(rows, "k int, s long, v int"), ["k"], "s", ["v"], step=50).collect()
    last: dict[int, int] = {}
    want = []
    for k, s, v in rows:
        want.append((k, s, v, last.get(k)))
        last[k] = v
    assert sorted(tuple(r) for r in got) == sorted(want)


def test_slots_and_bucket_files(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        group = TableGroup("g", 16)
        base = spark.range(500).withColumn("region", hashing.region_of(hashing.key_hash(F.col("id").cast("string")), 16))
        names = storage.write_group(group, {"a": base, "b": base.withColumn("v", F.lit(1))}, "cptest", {"a": ["id"], "b": ["id"]})
        files = spark.table(names["a"]).select("region", F.input_file_name().alias("f")).distinct()
        assert files.count() == 16 and files.select("f").distinct().count() == 16
        with plans.co_sliced(spark):
            joined = spark.table(names["a"]).hint("merge").join(spark.table(names["b"]).drop("region"), ["slot", "id"])
            plans.assert_no_exchange(joined)
            assert joined.count() == 500 and joined.groupBy("slot", "region").count().count() == 16
        one = storage.read_region(spark, group, names["a"], 3)
        assert one.filter("region <> 3").count() == 0 and one.count() == base.filter("region = 3").count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        for n in ("a", "b"):
            spark.sql(f"DROP TABLE IF EXISTS cptest_g_{n}")


def test_versions(spark, tmp_path):
    base = str(tmp_path / "state")
    one = spark.createDataFrame([(0, 1), (1, 2)], "region int, v int")
    assert storage.commit(one, base, compact=True, sort=["v"]) == 1
    spark.createDataFrame([(0, 99)], "region int, v int").write.parquet(f"{base}/v2")  # a writer that died before its commit
    assert storage.versions(spark, base) == [1] and storage.as_of(spark, base).count() == 2
    assert storage.commit(spark.createDataFrame([(0, 10), (1, 20)], "region int, v int"), base, regions=[1]) == 2
    assert {(r.region, r.v) for r in storage.as_of(spark, base).collect()} == {(0, 1), (1, 20)}
    assert {(r.region, r.v) for r in storage.as_of(spark, base, 1).collect()} == {(0, 1), (1, 2)}
    with pytest.raises(ValueError):
        storage.as_of(spark, base, 7)


def test_lists(spark):
    rows = spark.createDataFrame([("k", v) for v in range(10)] + [("m", 5)], "key string, v long")
    chunks = storage.chunked(rows, ["key"], "v", "v", 3)
    assert sorted((r.key, r.chunk_no, len(r.members)) for r in chunks.collect()) == [("k", 0, 3), ("k", 1, 3), ("k", 2, 3), ("k", 3, 1), ("m", 0, 1)]
    assert verify.same(storage.flatten(chunks, ["key"]).select("key", F.col("member").alias("v")), rows)
    one = spark.createDataFrame([([3, 4, 10, 300],), ([],)], "a array<long>")
    got = one.select(storage.delta_encode("a").alias("g"), "a").select("g", storage.delta_decode("g").alias("back"), "a", storage.varbyte_size("g").alias("n")).collect()
    assert got[0].g == [3, 1, 6, 290] and all(r.back == r.a for r in got) and got[0].n == 5
    names = registry.resolve(GROUP, None, rows.select(F.concat("key", F.col("v").cast("string")).alias("key"), F.col("v").alias("seq")), "key").new_keys
    fresh, way = storage.resplit(names, GROUP)
    assert fresh.filter("region div 2 <> shiftright(key_hash * 4, 32)").count() == 0 and way.count() == names.count()
    assert fresh.select("oid").distinct().count() == names.count()


def test_queue_and_policy(spark, tmp_path):
    path = str(tmp_path / "queue")
    rows = spark.createDataFrame([(k, f"x{k}") for k in range(50)], "seq long, key string")
    region = hashing.region_of(hashing.key_hash("key"), 4)
    queues.enqueue(rows, path, "op", region, 4)
    queues.enqueue(rows, path, "op", region, 4)  # a retried job
    assert queues.read(spark, path, "op").count() == 50
    stats = queues.depth(queues.read(spark, path, "op"), "op").cache()
    assert scheduler.ready(stats, scheduler.Policy(10**6)).count() == 0 and scheduler.ready(stats, scheduler.Policy(10**6), idle=True).count() == 4
    assert 1 <= scheduler.ready(stats, scheduler.Policy(10**6, max_buffered_bytes=400)).count() <= 4
    two = stats.union(stats.withColumn("op", F.lit("a")))
    assert [r.op for r in scheduler.order(two, "op_then_region").orderBy("step").collect()] == ["a"] * 4 + ["op"] * 4
    assert [r.region for r in scheduler.order(two, "region_then_op").orderBy("step").collect()] == [0, 0, 1, 1, 2, 2, 3, 3]
    assert scheduler.waves([1, 2, 3], 2) == [[1, 2], [3]] and len(scheduler.barrier(rows)) == 1


def test_rank_known_answers(spark):
    ring = spark.createDataFrame([(k, (k + 1) % 5) for k in range(5)], "src long, dst long")
    assert {r.score for r in rank.pagerank(ring, iters=5).collect()} == {rank.UNIT}
    star = spark.createDataFrame([(k, 0) for k in range(1, 5)], "src long, dst long")
    exact = {r.node: r.score for r in rank.pagerank(star, iters=3).collect()}
    assert exact[1] == 15 * rank.UNIT // 100 and exact[0] == (15 * rank.UNIT + 85 * 4 * exact[1]) // 100
    full = {r.node: r.score for r in rank.pagerank(star, iters=60, exact=False, dangling="redistribute", tol=1e-10).collect()}
    assert sum(full.values()) == pytest.approx(5) and full[0] > full[1]
    towards = spark.createDataFrame([(3, 5.0)], "node long, start double")
    own = {r.node: r.score for r in rank.pagerank(star, iters=20, exact=False, start=towards).collect()}
    assert own[3] > own[1]
    for norm, size in (("l1", 1), ("l2", 1)):
        got = rank.hits(star, 3, norm).filter("kind = 'hub'").collect()
        assert sum(r.score if norm == "l1" else r.score**2 for r in got) == pytest.approx(size)
    votes = rank.votes(star.withColumn("weight", F.lit(1)), spark.createDataFrame([(k, 100, 10) for k in range(5)], "node long, a long, b long"), iters=1, score_cols=("a", "b"))
    assert {(r.node, r.a, r.b) for r in votes.collect()} == {(0, 320, 32)} | {(k, 0, 0) for k in range(1, 5)}
    change = rank.delta(rank.pagerank(star, iters=1), rank.pagerank(star, iters=2)).first()
    assert change.n_changed == 1 and change.max_abs == change.sum_abs


def test_a_rank_step_moves_sums_only(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        nodes, edges = rank.prepare(spark.createDataFrame([(k % 50, (k * 7) % 60) for k in range(400)], "src long, dst long").distinct())
        now = nodes.withColumn("score", F.lit(rank.UNIT).cast("long"))
        for _ in range(2):
            step = rank._step(nodes, edges, now, 0.85, True, "drop", None, None)
            assert plans.exchanges(step) == 1
            now = rank.kept(step, "node", False)
        assert now.count() == nodes.count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_increments_reach_the_fixed_point(spark):
    path = spark.createDataFrame([(0, 1), (1, 2), (0, 2), (2, 3)], "src long, dst long")
    got = {r.node: r.total_inc for r in rank.propagate(path, spark.createDataFrame([(0, 10**6)], "node long, inc long"), eps=1).collect()}
    assert got == {0: 10**6, 1: 425_000, 2: 425_000 + 361_250, 3: 361_250 + 307_062}


def test_crawl(spark):
    edges = spark.createDataFrame([(0, 1), (1, 2), (2, 0), (2, 3), (9, 8)], "src long, dst long")
    assert {(r.node, r.depth) for r in crawl.bfs(edges, spark.createDataFrame([(0,)], "node long")).collect()} == {(0, 0), (1, 1), (2, 2), (3, 3)}
    urls = spark.createDataFrame([("u", 1), ("v", 2), ("u", 3)], "target string, seq long")
    rows, new = crawl.mark_visited(GROUP, None, urls)
    assert {(r.seq, r.seen) for r in rows.collect()} == {(1, False), (2, False), (3, True)}
    again, none = crawl.mark_visited(GROUP, new, urls)
    assert {r.seen for r in again.collect()} == {True} and none.count() == 0
    best = crawl.next_by_score(spark.createDataFrame([("a",), ("b",), ("c",)], "target string"), spark.createDataFrame([("b", 5)], "target string, score long"), 2)
    assert [r.target for r in best.collect()] == ["b", "a"]


def test_search(spark):
    places = text.tokens(spark.createDataFrame([(1, "of the of the"), (2, "the of")], "doc_id long, text string"))
    assert {(r.doc_id, r.n_occurrences) for r in search.phrase(places, ["of", "the"]).collect()} == {(1, 2)}
    asked = spark.createDataFrame([(1, "of"), (1, "the"), (2, "none")], "query_id long, word string")
    assert {(r.query_id, r.doc_id, r.rk) for r in search.batch(asked, places.select("word", "doc_id").distinct(), "all", 1).collect()} == {(1, 1, 1)}


def test_meters_and_placement(spark):
    df = spark.createDataFrame([(0,)] * 6 + [(1,)] * 2, "region int")
    row = meters.balance(df, regions=4).first()
    assert (row.n_regions, row.min_n, row.max_n, row.mean_n) == (2, 0, 6, 2.0)
    assert meters.effectiveness(spark.createDataFrame([(0, 6), (1, 2)], "node int, n long"), 2).first().eff == pytest.approx(4 / 6)
    got = spark.range(8).select(placement.assign(F.col("id"), 8, 2, [3.0, 1.0]).alias("n")).collect()
    assert [r.n for r in got] == [0] * 6 + [1] * 2
    assert placement.rebalance(spark.createDataFrame([(0, 5.0), (1, 3.0), (2, 2.0)], "region int, load double"), 2) == [(0, 0), (1, 1), (2, 1)]
    told = conditions.check(TableGroup("x", 2), df).first()
    assert told.n_items == 8 and told.max_over_mean == pytest.approx(1.5) and not told.even_ok
    with meters.measured("y", 10, 4, spark) as run:
        spark.range(10**7).select(F.max(F.xxhash64("id"))).collect()
    assert 0 <= meters.application_cpu(run) <= meters.cpu(run) <= 1 and len(run.busy) == 1 and all(0 <= x <= 1 for x in meters.idle_by_node(run).values())
    with meters.measured("x", 10, 1) as run:
        sum(range(10**6))
    assert meters.rate(run) > 0 and 0 <= meters.cpu(run) <= 1 and meters.idle(run) == 1 - meters.cpu(run) and meters.compare(run, run) == 1


def test_urls_and_html(spark):
    rows = spark.createDataFrame([("HTTP://WWW.A.com/x?q=1#f",), ("http://b.org",), (None,)], "url string")
    got = [r[0] for r in rows.select(text.canonical("url")).collect()]
    assert got[:2] == ["http://www.a.com/x", "http://b.org"] and got[2] is None
    assert rows.select(text.canonical("url", keep_query=True, drop_scheme=True, drop_prefix=True)).first()[0] == "a.com/x?q=1"
    html = spark.createDataFrame([("<title>T</title><script>x<y</script><p>a\n <b>b</b>",), ("",), (None,)], "html string")
    assert [tuple(r) for r in html.select(text.title("html"), text.strip_html("html")).collect()] == [("T", "T a b"), ("", ""), (None, None)]
    assert text.tokens(spark.createDataFrame([(1, None), (2, ""), (3, "...")], "doc_id long, text string")).count() == 0


def test_joins(spark):
    left = spark.createDataFrame([("a", k) for k in range(50)] + [("b", 1)], "k string, v int")
    right = spark.createDataFrame([("a", 10), ("b", 20)], "k string, w int")
    heavy = spark.createDataFrame([("a",)], "k string")
    assert verify.same(joins.salted(left, right, "k", 4, heavy).select("k", "v", "w"), left.join(right, "k").select("k", "v", "w"))
    assert verify.same(joins.salted(left, right, "k", 4).select("k", "v", "w"), left.join(right, "k").select("k", "v", "w"))
    bands = spark.createDataFrame([("x", 5.0, 25.0)], "name string, lo double, hi double")
    assert joins.binned_range(left, bands, "v", "lo", "hi", 4.0).count() == 21


def test_sources(spark, small, tmp_path):
    df = sources.table(spark, small, "orders", ["o_orderkey"], "o_totalprice > 1000")
    assert plans.read_columns(df)[0].count(":") == 2 and "GreaterThan(o_totalprice,1000.0)" in plans.pushed_filters(df)[0]
    (tmp_path / "bad.csv").write_text("1,x\nnope,y\n")
    rows = sources.load(spark, str(tmp_path / "bad.csv"), "csv", "a int, b string")
    assert rows.filter("a is null").count() == 1
    with pytest.raises(Exception):  # noqa: B017
        sources.load(spark, str(tmp_path / "bad.csv"), "csv", "a int, b string", "FAILFAST").collect()
    path = str(tmp_path / "part")
    both = spark.createDataFrame([(1, "x"), (2, "y")], "v int, p string")
    sources.write(both, path, partition_by=["p"])
    sources.write(both.filter("v = 1").withColumn("v", F.lit(9)), path, mode="overwrite_partitions", partition_by=["p"])
    assert {(r.v, r.p) for r in spark.read.parquet(path).collect()} == {(9, "x"), (2, "y")}
    sources.write(both, "", "noop")
    (tmp_path / "p1.html").write_text("<p>")
    assert sources.pages_binary(spark, str(tmp_path / "p1.html")).first().length == 3
