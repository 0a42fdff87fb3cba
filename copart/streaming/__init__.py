"""Queues that fill while they are drained: Structured Streaming twins of the batch operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.streaming.query import StreamingQuery

from copart.functions import hashing
from copart.model import TABLES


def read(spark: SparkSession, folder: str, name: str, files_per_batch: int = 1) -> DataFrame:
    """New Parquet files of a folder under a table's schema; event time as a timestamp with zone."""
    df = spark.readStream.schema(TABLES[name]).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return df.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in df.columns else df


def ingest(stream: DataFrame, path: str, checkpoint: str, key: str, regions: int) -> StreamingQuery:
    """Appends inputs to a queue directory by region, each exactly once."""
    rows = stream.withColumn("region", hashing.region_of(hashing.key_hash(F.col(key).cast("string")), regions))
    return rows.writeStream.format("parquet").partitionBy("region").option("checkpointLocation", checkpoint).trigger(availableNow=True).start(path)


def timed_drains(stream: DataFrame, checkpoint: str, drain: Callable[[DataFrame, int], None]) -> StreamingQuery:
    """drain(inputs, batch number) for each batch; a replayed batch has the same number, so commits can be told apart."""
    return stream.writeStream.foreachBatch(drain).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windows(stream: DataFrame, every: str, length: str | None = None, late: str = "1 hour", gap: str | None = None) -> DataFrame:
    """Counts and sums by window and type: tumbling, sliding (length) or sessions of a user (gap)."""
    rows = stream.withWatermark("ts", late)
    if gap:
        return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    w = F.window("ts", length or every, every)
    return rows.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def first_seen(stream: DataFrame, key: str, late: str | None = None) -> DataFrame:
    """Visited check: the first row of each key; with `late` keys are forgotten after that time."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key]) if late else stream.dropDuplicates([key])


def with_scores(stream: DataFrame, scores: DataFrame, key: str) -> DataFrame:
    return stream.join(scores, key, "left")


def pairs_within(left: DataFrame, right: DataFrame, key: str, seconds: int, late: str = "1 day") -> DataFrame:
    """Pairs of a key whose right time is at most `seconds` after the left one; state goes with the watermark."""
    a = left.withWatermark("ts", late).alias("a")
    b = right.withWatermark("ts", late).alias("b")
    near = F.expr(f"a.{key} = b.{key} AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL {seconds} SECONDS")
    return a.join(b, near)


def split_late(batch: DataFrame, since: str) -> tuple[DataFrame, DataFrame]:
    """(in time, late): late rows go to a side queue and not into the window."""
    return batch.filter(F.col("ts") >= F.lit(since).cast("timestamp")), batch.filter(F.col("ts") < F.lit(since).cast("timestamp"))


class Counter(StatefulProcessor):
    """Counts and sums of a key, kept across batches."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("counter", "n long, total double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n, total = self.state.get() if self.state.exists() else (0, 0.0)
        for pdf in rows:
            n, total = n + len(pdf), total + float(pdf["value"].sum())
        self.state.update((n, total))
        yield pd.DataFrame({"key": [key[0]], "n": [n], "total": [total]})

    def close(self) -> None:
        pass


def counters(stream: DataFrame, key: str = "user_id") -> DataFrame:
    """(key, n, total) after each batch. Needs the RocksDB state store."""
    schema = "key long, n long, total double"
    return stream.groupBy(key).transformWithStateInPandas(statefulProcessor=Counter(), outputStructType=schema, outputMode="Update", timeMode="None")
