"""Streams give what the batch twins give."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from copart import streaming, verify
from copart.functions import hashing
from copart.sources import table


@pytest.fixture(scope="module")
def folder(spark, small, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events"))
    table(spark, small, "events").orderBy("event_id").repartitionByRange(3, "event_id").write.mode("overwrite").parquet(path)
    return path


def drained(df, tmp_path, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_ingest_once(spark, folder, small, tmp_path):
    out, state = str(tmp_path / "q"), str(tmp_path / "c")
    for _ in range(2):  # the second run finds nothing new
        streaming.ingest(streaming.read(spark, folder, "events"), out, state, "user_id", 8).awaitTermination()
    got = spark.read.parquet(out)
    assert got.count() == table(spark, small, "events").count()
    assert got.filter(F.col("region") != hashing.region_of(hashing.key_hash(F.col("user_id").cast("string")), 8)).count() == 0


def test_windows(spark, folder, small, tmp_path):
    got = drained(streaming.windows(streaming.read(spark, folder, "events"), "1 day"), tmp_path, "w1", "complete")
    want = table(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    assert verify.same(got.select("w", "event_type", "n"), want)


def test_first_seen_and_drains(spark, folder, small, tmp_path):
    got = drained(streaming.first_seen(streaming.read(spark, folder, "events").select("user_id"), "user_id"), tmp_path, "s1")
    assert verify.same(got, table(spark, small, "events", ["user_id"]).distinct())
    seen = []
    streaming.timed_drains(streaming.read(spark, folder, "events"), str(tmp_path / "d"), lambda df, k: seen.append((k, df.count()))).awaitTermination()
    assert sum(n for _, n in seen) == table(spark, small, "events").count() and len({k for k, _ in seen}) == len(seen) > 1


def test_counters(spark, folder, small, tmp_path):
    got = drained(streaming.counters(streaming.read(spark, folder, "events")), tmp_path, "c1", "update")
    last = got.groupBy("key").agg(F.max("n").alias("n"))
    want = table(spark, small, "events").groupBy(F.col("user_id").alias("key")).agg(F.count(F.lit(1)).alias("n"))
    assert verify.same(last, want)


def test_pairs_and_late(spark, folder, small, tmp_path):
    stream = streaming.read(spark, folder, "events", files_per_batch=10)
    a, b = stream.filter("event_type = 'click'"), streaming.read(spark, folder, "events", 10).filter("event_type = 'purchase'")
    got = drained(streaming.pairs_within(a, b, "user_id", 3600).select(F.col("a.event_id").alias("x"), F.col("b.event_id").alias("y")), tmp_path, "p1")
    rows = table(spark, small, "events")
    c = rows.filter("event_type = 'click'").select(F.col("event_id").alias("x"), "user_id", F.col("ts").alias("t"))
    p = rows.filter("event_type = 'purchase'").select(F.col("event_id").alias("y"), "user_id", F.col("ts").alias("u"))
    want = c.join(p, "user_id").filter("u >= t and u <= t + interval 1 hour").select("x", "y")
    assert verify.same(got, want)
    batch = rows.withColumn("ts", F.col("ts").cast("timestamp"))
    on_time, late = streaming.split_late(batch, "2024-01-10")
    assert on_time.count() + late.count() == batch.count()
