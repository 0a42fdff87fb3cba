"""Joins that Spark has no single operator for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def salted(left: DataFrame, right: DataFrame, on: str, salts: int, heavy: DataFrame | None = None, how: str = "inner") -> DataFrame:
    """An equi join whose left side is dealt over `salts` parts; only heavy keys' right rows are copied, if given."""
    if heavy is None:
        flagged, other = left.withColumn("__heavy", F.lit(True)), right.withColumn("__heavy", F.lit(True))
    else:
        keys = heavy.select(on).distinct().withColumn("__heavy", F.lit(True))
        flagged = left.join(keys, on, "left").withColumn("__heavy", F.coalesce("__heavy", F.lit(False)))
        other = right.join(keys, on, "left").withColumn("__heavy", F.coalesce("__heavy", F.lit(False)))
    part = F.when(F.col("__heavy"), F.pmod(F.xxhash64(*left.columns), F.lit(salts))).otherwise(F.lit(0))
    flagged = flagged.withColumn("__salt", part.cast("int"))
    copies = F.when(F.col("__heavy"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    other = other.withColumn("__salt", F.explode(copies))
    return flagged.drop("__heavy").join(other.drop("__heavy"), [on, "__salt"], how).drop("__salt")


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: str, tie: str) -> DataFrame:
    """left with right's latest value of the key before (or at) the time: one shuffle, one sort. tie orders equal times."""
    a = left.withColumn("__value", F.lit(None).cast(dict(right.dtypes)[value])).withColumn("__left", F.lit(1))
    b = right.select(key, time, tie, F.col(value).alias("__value"), F.lit(0).alias("__left"))
    w = Window.partitionBy(key).orderBy(time, tie, "__left").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(f"last_{value}", F.last("__value", ignorenulls=True).over(w))
    return both.filter("__left = 1").drop("__value", "__left")


def binned_range(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """points within [low, high] of ranges: an equi join on bins of `width`, then the exact test."""
    bins = F.sequence(F.floor(F.col(low) / width).cast("long"), F.floor(F.col(high) / width).cast("long"))
    a = points.withColumn("__bin", F.floor(F.col(point) / width).cast("long"))
    b = ranges.withColumn("__bin", F.explode(bins))
    return a.join(b, "__bin").filter(F.col(point).between(F.col(low), F.col(high))).drop("__bin")


def interval(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of a key whose right time is at most `seconds` after the left one: bins of that length keep groups short."""
    epoch = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    span = seconds * 1_000_000
    a = left.withColumn("__bin", F.explode(F.array(F.floor(epoch(left_time) / span), F.floor(epoch(left_time) / span) + 1)))
    b = right.withColumn("__bin", F.floor(epoch(right_time) / span))
    near: Column = (epoch(right_time) >= epoch(left_time)) & (epoch(right_time) <= epoch(left_time) + span)
    return a.join(b, [key, "__bin"]).filter(near).drop("__bin")
