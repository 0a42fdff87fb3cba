"""Lists in chunks: cut, appended, compacted, with runs and slices so short that chunks go on over them."""

from __future__ import annotations

from pyspark.sql import functions as F

from catalog.queries import QUERIES
from copart import storage


def lists(rows):
    out: dict = {}
    for r in sorted(rows.collect(), key=lambda r: r.chunk_no):
        out.setdefault(r.word, []).append(list(r.members))
    return out


def cut(members, n):
    return [members[k:k + n] for k in range(0, len(members), n)]


def test_chunks_over_runs_and_slices(spark):
    want = {"a": list(range(0, 200, 3)), "b": [5], "c": [1, 63, 64, 65, 190], "d": list(range(40, 57))}
    rows = spark.createDataFrame([(w, x) for w, xs in want.items() for x in xs], "word string, doc_id long").repartition(5)
    for step in (1, 7, 64, 4096):
        short = storage.chunked(rows, ["word"], "doc_id", "doc_id", 4, step)
        assert lists(short) == {w: cut(xs, 4) for w, xs in want.items()}
    short = storage.chunked(rows.filter("doc_id % 2 = 0"), ["word"], "doc_id", "doc_id", 4, 7)
    late = storage.chunked(rows.filter("doc_id % 2 = 1"), ["word"], "doc_id", "doc_id", 4, 7).withColumn("chunk_no", F.col("chunk_no") + 1000)
    order = {w: sorted(xs, key=lambda x: (x % 2, x)) for w, xs in want.items()}
    for step in (1, 3, 1 << 18):
        assert lists(storage.compact(short.unionByName(late), ["word"], 8, step)) == {w: cut(xs, 8) for w, xs in order.items()}


def test_compaction_moves_lists_few_times(spark, tmp_path):
    """Documents that come twice count once; the plan moves lists three times and shares those exchanges."""
    texts = [(0, "a b a c"), (1, "a"), (1, "a b"), (2, None), (3, ""), (70_000, "c a"), (140_000, "C d")]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        df = QUERIES["compaction_roundtrip"](spark, str(tmp_path))
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert [tuple(r) for r in df.collect()] == [(4, 9, 0)]
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
    assert plan.replace("ReusedExchange", "").count("+- Exchange hashpartitioning") < 20
