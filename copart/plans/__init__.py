"""What a plan must look like, and helpers that shape it."""

from __future__ import annotations

import re
import threading
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copart.functions import oid as oids


_inside = [0]
_lock = threading.Lock()
_before: dict[str, str | None] = {}


@contextmanager
def co_sliced(spark: SparkSession) -> Iterator[None]:
    """Joins on (slot, key) of tables bucketed by slot run without an exchange inside this block.

    The setting must not be left on for a whole session: with it Spark 4.1 takes a union of frames that are partitioned
    by different keys for co-partitioned, and an aggregate over them goes wrong. Unions claim no partitioning in here.
    Several threads may be inside; the last one out restores the settings.
    """
    wanted = {"spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.unionOutputPartitioning": "false"}
    with _lock:
        if not _inside[0]:
            _before.update({k: spark.conf.get(k, None) for k in wanted})
        _inside[0] += 1
        for k, v in wanted.items():
            spark.conf.set(k, v)
    try:
        yield
    finally:
        with _lock:
            _inside[0] -= 1
            for k, v in _before.items() if not _inside[0] else ():
                spark.conf.set(k, v) if v is not None else spark.conf.unset(k)


@contextmanager
def tidied(spark: SparkSession) -> Iterator[None]:
    """Shuffle files go at the end of the action that wrote them, and not when the driver collects its garbage. A later action
    on the same frame computes them anew."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, "false")
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    """Shuffles of the physical plan before it runs."""
    return len(re.findall(r"^[\s:+\-*()\d]*(?:\(\d+\) )?Exchange ", text(df), re.M))


def assert_no_exchange(df: DataFrame) -> None:
    if exchanges(df):
        raise AssertionError(f"the plan shuffles:\n{text(df)}")


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", text(df))


def by_oid(df: DataFrame, ids: list[int], slot_by_region: dict[int, int] | None = None) -> DataFrame:
    """Rows of some ids; regions, or bucket slots, follow from the ids and prune the scan."""
    regions = sorted({i >> oids.LOCAL_BITS for i in ids})
    df = df.filter(F.col("oid").isin(ids))
    if slot_by_region is not None:
        return df.filter(F.col("slot").isin([slot_by_region[r] for r in regions]))
    return df.filter(F.col("region").isin(regions))
