"""Tables, queues and drains on disk."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from copart import plans, registry, storage
from copart.functions import text
from copart.model import Operation, TableGroup
from copart.operators import hits, links, scores, stored
from copart.scheduler import Policy
from copart.store import Engine, GroupStore

WORD, URL, DOC = TableGroup("w", 4), TableGroup("u", 4), TableGroup("d", 4)
PAGES = [
    (1, "http://a/1", '<a href="/2">x</a><a href="/3">'), (2, "http://a/2", '<a href="/1"><a href="/1">'), (3, "http://a/3", '<a href="/3">'), (4, "http://b/4", '<A class="q" href="http://a/1">'), (5, "http://b/5", None), (6, "http://b/6", "no links <a href=bare>"),
    (7, None, '<a href="http://a/2"><a href="/lost">'),
]
DOCS = [(1, "b a a"), (2, "a c"), (3, ""), (4, None), (5, "a " * 20), (6, "new c b")]


def docs(spark):
    return spark.createDataFrame(DOCS, "doc_id long, text string")


def lists(rows, key, member):
    out = {}
    for r in sorted(rows.collect(), key=lambda r: r.seq):
        out.setdefault(r[key], []).append(r[member])
    return out


def test_worked_example_through_queues(spark):
    store = links.linked(spark, spark.createDataFrame(PAGES, "page_id long, url string, html string"), URL)
    name = {r.oid: r.key_text for r in store.table("keys").collect()}
    assert len(name) == len(set(name.values())) == 7
    back, out = lists(store.table("links"), "dst", "src"), lists(store.table("links_out"), "src", "dst")
    assert {name[k]: [name[m] for m in v] for k, v in back.items()} == {"http://a/2": ["http://a/1", "page:7"], "http://a/3": ["http://a/1", "http://a/3"], "http://a/1": ["http://a/2", "http://a/2", "http://b/4"]}
    assert {name[k]: [name[m] for m in v] for k, v in out.items()} == {"http://a/1": ["http://a/2", "http://a/3"], "http://a/2": ["http://a/1"] * 2, "http://a/3": ["http://a/3"], "http://b/4": ["http://a/1"], "page:7": ["http://a/2"]}
    for table in ("keys", "links", "links_out"):  # a bucket is a region, and ids name it
        assert store.table(table).groupBy("slot").agg(F.countDistinct("region").alias("n")).filter("n > 1").count() == 0


def test_drains_by_region_and_batch(spark):
    """However inputs are cut into batches and drains, names, ids and hits are the same; cold regions' files stay."""
    inputs = hits.queue_inputs(text.tokens(docs(spark)), WORD).cache()
    want = sorted(tuple(r) for r in registry.resolve(WORD, None, hits.inputs(text.tokens(docs(spark))), "word").new_keys.select("region", "key_text", "oid").collect())
    op, store = stored.hit_build(WORD), hits.store(spark, WORD)
    for part in ("doc_id < 3", "doc_id >= 3"):
        store.enqueue("hit_build", inputs.filter(part))
        full = sorted(r.region for r in inputs.select("region").distinct().collect())
        before = store.layers
        store.drain(op, full[:1])
        assert len(store.layers) == 2 and {layer["tables"]["keys"] for layer in store.layers} & {layer["tables"]["keys"] for layer in before}
        assert store.pending("hit_build").filter(F.col("region") == full[0]).count() == 0
        store.enqueue("hit_build", inputs.filter("false"))  # waits behind what is being drained
        store.drain(op)
        store.drain(op)
        assert store.pending("hit_build") is None and store.drain(op) == {}
    got = store.table("keys").select("region", "key_text", "oid")
    assert sorted(tuple(r) for r in got.collect()) == want and store.table("hits").count() == inputs.count()
    assert store.table("hits", [2]).filter("region <> 2").count() == 0
    for layer in store.layers:
        for name in layer["tables"].values():
            spark.sql(f"DROP TABLE IF EXISTS {name}")  # as in another session; external files stay
    again = GroupStore.open(spark, WORD, store.base)
    assert again.table("hits").count() == inputs.count() and GroupStore.open(spark, WORD, store.base, 1).table("hits").count() == 0
    with pytest.raises(ValueError):
        GroupStore.open(spark, TableGroup("w", 8), store.base)


def test_a_drain_that_dies_leaves_nothing(spark):
    inputs = hits.queue_inputs(text.tokens(docs(spark)), WORD)
    store = hits.store(spark, WORD)
    store.enqueue("hit_build", inputs)
    commit, store._commit = store._commit, lambda: (_ for _ in ()).throw(OSError("lost"))
    with pytest.raises(OSError):
        store.drain(stored.hit_build(WORD))
    back = GroupStore.open(spark, WORD, store.base)
    assert back.table("hits").count() == 0 and back.table("keys").count() == 0
    back.drain(stored.hit_build(WORD))
    assert back.table("hits").count() == inputs.count() and back.table("hits").dropDuplicates(["word_oid", "doc_id"]).count() == inputs.count()


def test_drains_move_no_state(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        store = hits.store(spark, WORD)
        store.enqueue("hit_build", hits.queue_inputs(text.tokens(docs(spark)), WORD))
        with plans.co_sliced(spark):
            changed, _ = stored.hit_build(WORD).run({"keys": store.table("keys")}, store.pending("hit_build"))
            for df in changed.values():
                plans.assert_no_exchange(df)
        shuffles = Operation("shuffles", "w", ("keys",), ("keys",), lambda t, q: ({"keys": t["keys"].repartition(3, "oid")}, {}))
        store.enqueue("shuffles", hits.queue_inputs(text.tokens(docs(spark)), WORD))
        with pytest.raises(AssertionError):
            store.drain(shuffles)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


@pytest.mark.parametrize("least", [1, 3, 1000])
def test_engine_runs_a_chain_over_two_groups(spark, least):
    built = hits.store(spark, WORD)
    asked = scores.store(spark.createDataFrame([(1, 10), (2, 20), (5, 50)], "doc_id long, score long"), DOC)
    engine = Engine([built, asked], [stored.hit_build(WORD), stored.score_query(DOC), stored.score_fill(WORD)], {"keys": "w", "hits": "w", "scores": "d"})
    engine.enqueue("hit_build", hits.queue_inputs(text.tokens(docs(spark)), WORD))
    engine.run(Policy(least))
    engine.enqueue("score_query", scores.queue_inputs(built.table("hits"), DOC.regions))
    engine.run(Policy(least))
    got = {(r.doc_id, r.score) for r in built.table("hits").collect()}
    assert got == {(1, 10), (2, 20), (5, 50), (6, -1)} and built.table("hits").count() == 8
    assert {op for op, _ in engine.plan} == {"hit_build", "score_query", "score_fill"}
    assert built.bytes_of(built.layers[0]["tables"]["hits"]) > 0
    with pytest.raises(ValueError):
        Engine([built, asked], [Operation("two", "w", ("keys", "scores"), (), lambda t, q: ({}, {}))], {"keys": "w", "scores": "d"})


def test_groups_drain_at_the_same_time(spark):
    """Two groups, each with an operation that waits: one step drains both."""
    stores = [GroupStore(spark, TableGroup(n, 2)).create({f"t{n}": spark.createDataFrame([(0, 0)], "region int, v long")}) for n in ("a", "b")]
    ops = [Operation(f"op{n}", n, (f"t{n}",), (f"t{n}",), lambda t, q, n=n: ({f"t{n}": t[f"t{n}"].withColumn("v", F.col("v") + 1)}, {})) for n in ("a", "b")]
    engine = Engine(stores, ops, {"ta": "a", "tb": "b"})
    for n in ("a", "b"):
        engine.enqueue(f"op{n}", spark.createDataFrame([(0, 1), (1, 2)], "region int, seq long"))
    assert engine.step(Policy(1)) and sorted(op for op, _ in engine.plan) == ["opa", "opb"]
    assert [s.table(f"t{s.group.name}").first().v for s in stores] == [1, 1] and not engine.step(Policy(1))


def test_late_scores_win(spark):
    built = hits.store(spark, WORD)
    built.enqueue("hit_build", hits.queue_inputs(text.tokens(docs(spark)), WORD))
    built.drain(stored.hit_build(WORD))
    address = built.table("hits").select("region", "word_oid", "doc_id")
    for seq, score in ((2, 7), (1, 5)):
        built.enqueue("score_fill", address.withColumn("seq", F.lit(seq).cast("long")).withColumn("score", F.lit(score).cast("long")))
    built.drain(stored.score_fill(WORD))
    assert {r.score for r in built.table("hits").collect()} == {7}


def test_a_popular_key_is_numbered_in_runs(spark):
    """A word in every document: numbers come from sums over runs, so no window sees all of its rows."""
    rows = spark.range(3000).select(F.lit("the").alias("word"), F.col("id").alias("doc_id")).union(spark.createDataFrame([("rare", 5), ("rare", 2999)], "word string, doc_id long"))
    got = {(r.word, r.doc_id): r.at for r in storage.numbered(rows, ["word"], "doc_id", 100, "at").collect()}
    assert got == {("the", k): k for k in range(3000)} | {("rare", 5): 0, ("rare", 2999): 1}
    longest = storage.numbered(rows, ["word"], "doc_id", 100, "at")._jdf.queryExecution().toString()
    assert "windowspecdefinition(word#" in longest and "__run" in longest
    parts = [storage.chunked(rows.filter(f"doc_id % 2 = {k}"), ["word"], "doc_id", "doc_id", 16, 100).withColumn("chunk_no", F.col("chunk_no") + 1000 * k) for k in (0, 1)]
    short = parts[0].union(parts[1])
    dense, info = storage.compact_with_pointers(short, storage.pointers(short, ["word"]).withColumn("state", F.lit("known")), ["word"])
    assert {r.word: (r.first_chunk, r.last_chunk, r.n_chunks, r.n_members, r.state) for r in info.collect()} == {"the": (0, 46, 47, 3000, "known"), "rare": (0, 0, 1, 2, "known")}
    assert dense.filter(F.size("members") > 64).count() == 0
    gaps = storage.gap_chunks(storage.chunked(rows, ["word"], "doc_id", "doc_id", 64, 100), ["word"])
    assert {r.word: r.s for r in gaps.groupBy("word").agg(F.sum(F.aggregate("gaps", F.lit(0).cast("long"), lambda a, x: a + x)).alias("s")).collect()} == {"the": 2999, "rare": 2999}
