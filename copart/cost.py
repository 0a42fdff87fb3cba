"""The closed-form cost model, as columns over rows of parameters, and as plain arithmetic."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Milliseconds of an operation whose blocks are in memory: 5,200 a second.
HIT_MS = 1000 / 5200
PARAMS = "scenario string, n int, d_bytes double, m_bytes double, seek_s double, rate double, ops double, input_bytes double"


@dataclass(frozen=True)
class CostParams:
    """Tables touched by an operation, bytes of data and memory, seconds of a seek, bytes a second, operations, bytes
    of an input."""

    scenario: str = "example"
    n: int = 3
    d_bytes: float = 10e9
    m_bytes: float = 100e6
    seek_s: float = 9e-3
    rate: float = 30e6
    ops: float = 50e6
    input_bytes: float = 100.0
    stripes: int = 1

    def row(self) -> tuple:
        return (self.scenario, self.n, self.d_bytes, self.m_bytes, self.seek_s / self.stripes, self.rate * self.stripes, self.ops, self.input_bytes)


def frame(spark: SparkSession, params: list[CostParams]) -> DataFrame:
    return spark.createDataFrame([p.row() for p in params], PARAMS)


def hit_ratio() -> Column:
    return F.least(F.lit(1.0), F.col("m_bytes") / F.col("d_bytes"))


def immediate_ms() -> Column:
    return (1 - hit_ratio()) * F.col("n") * F.col("seek_s") * 1000


def batched_bytes() -> Column:
    return 2 * F.col("input_bytes") * F.col("ops") + 2 * F.col("d_bytes")


def batched_ms() -> Column:
    return batched_bytes() / (F.col("ops") * F.col("rate")) * 1000


def speedup() -> Column:
    return immediate_ms() / batched_ms()


def regions() -> Column:
    return F.ceil(F.col("d_bytes") / F.col("m_bytes"))


def break_even_ops() -> Column:
    """Operations in a full drain from which batches pay."""
    return F.floor(2 * F.col("d_bytes") / (F.col("rate") * immediate_ms() / 1000 - 2 * F.col("input_bytes")))


def model(params: DataFrame) -> DataFrame:
    return params.select("scenario", hit_ratio().alias("hit_ratio"), immediate_ms().alias("immediate_ms"), batched_ms().alias("batched_ms"), speedup().alias("speedup"), regions().cast("long").alias("regions"))


def seek_floor(seeks: Column, seek_ms: float = 9.0) -> Column:
    """Operations a second if each waits for so many seeks."""
    return 1000 / (seeks * F.lit(seek_ms))
