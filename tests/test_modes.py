"""Modes over a queue on disk: no exchange where regions are, runs of the order elsewhere, nothing left behind."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from catalog import measures
from copart import plans, runner, verify
from copart.functions import text
from copart.model import TableGroup
from copart.operators import hits
from copart.runner import BulkBuild, HostOrdered, PlainShuffle, RegionBatched, SingleRegion, Stored, named

GROUP = TableGroup("word", 4)
DOCS = [(k, " ".join(f"w{(k * j * j) % 23}" for j in range(k % 7 + 2)) + " a A") for k in range(40)] + [(40, None), (7, "w1 zz")]


@pytest.fixture
def queue(spark):
    store = hits.filled(spark, spark.createDataFrame(DOCS, "doc_id long, text string"), [10, 25], GROUP)
    yield store, store.pending("hit_build").withColumn("word", F.col("key_text"))
    store.drop()


def test_queue_has_all_inputs(spark, queue):
    want = hits.queue_inputs(text.tokens(spark.createDataFrame(DOCS, "doc_id long, text string")), GROUP)
    assert verify.same(want, queue[1].drop("slot", "word"))  # document 7 comes twice


def test_modes_over_a_queue_agree(queue):
    store, inputs = queue
    base = named(BulkBuild(4).run(GROUP, inputs))
    cuts = (10 * text.SEQ, 10 * text.SEQ + 3, 25 * text.SEQ)
    for mode in (RegionBatched(4), RegionBatched(4, 20), SingleRegion(cuts), HostOrdered(cuts=("w1", "w15", "x")), PlainShuffle(4, cuts), Stored(4, store=store)):
        assert verify.same(base, named(mode.run(GROUP, inputs)))


def test_queued_inputs_do_not_move(spark, queue):
    with plans.co_sliced(spark):
        for mode in (RegionBatched(4), BulkBuild(4)):
            plans.assert_no_exchange(named(mode.run(GROUP, queue[1]), "slot"))


def test_runs_of_the_order_give_the_same_ids(queue):
    cuts = tuple(k * text.SEQ for k in (3, 10, 11, 30))
    whole, cut = SingleRegion().run(GROUP, queue[1]).registry, SingleRegion(cuts).run(GROUP, queue[1]).registry
    assert verify.same(whole, cut) and cut.select("oid").distinct().count() == cut.count()


def test_words_are_created_once():
    import pyarrow as pa

    def batch(words, oids):
        n = len(words)
        return pa.RecordBatch.from_arrays([pa.array([1] * n, pa.int32()), pa.array(words), pa.array(range(n), pa.int64()), pa.array([[1]] * n, pa.list_(pa.int32())), pa.array(range(n), pa.int64()), pa.array(oids, pa.int64())], names=list("abcdef"))

    out = list(runner._one_by_one(3)(iter([batch(["x", "y", "p"], [1, 3, None]), batch(["y", "q", "p"], [None] * 3), batch(["q", "r"], [None] * 2)])))
    assert [(o, w) for b in out for o, w in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)] == [(4, "p"), (3, None), (5, "q"), (4, None), (5, None), (6, "r")]


def test_mode_equivalence_keeps_sums_only(spark, small, monkeypatch):
    sizes = []
    for module in (measures, runner):
        monkeypatch.setattr(module, "staged", lambda df, keep=module.staged: (sizes.append((out := keep(df)).count()), out)[1])
    runs_of = measures.runs_of
    monkeypatch.setattr(measures, "runs_of", lambda rows: runs_of(rows, most=3, least=60))
    before = {t.name for t in spark.catalog.listTables()}
    got = measures.mode_equivalence(spark, small).collect()
    assert len(got) == 7 and {(r.n_rows, r.n_diff) for r in got} == {(50243, 0)}
    assert len(sizes) == 15 and max(sizes) == 1  # nothing but sums is checkpointed: 3 modes whole, 4 in 3 parts each
    assert {t.name for t in spark.catalog.listTables()} == before
