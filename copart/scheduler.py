"""When and in which order regions are drained. Works on statistics of queues, never on inputs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Policy:
    min_batch: int = 1000
    max_buffered_bytes: int | None = None


def ready(stats: DataFrame, policy: Policy = Policy(), idle: bool = False) -> DataFrame:
    """Rows of stats (op, region, n_rows, bytes) to drain.

    Long enough queues; everything if nothing else can run; and the longest ones while all buffered input is above
    its cap.
    """
    long = (F.col("n_rows") > 0) if idle else (F.col("n_rows") >= policy.min_batch)
    if policy.max_buffered_bytes is None:
        return stats.filter(long)
    before = Window.orderBy(F.desc("bytes"), "op", "region").rowsBetween(Window.unboundedPreceding, -1)
    total = stats.agg(F.coalesce(F.sum("bytes"), F.lit(0)).alias("__total"))
    rows = stats.crossJoin(F.broadcast(total)).withColumn("__before", F.coalesce(F.sum("bytes").over(before), F.lit(0)))
    over = F.col("__total") - F.col("__before") > policy.max_buffered_bytes
    return rows.filter(long | over).drop("__total", "__before")


def order(plan: DataFrame, how: str = "op_then_region") -> DataFrame:
    """plan with a step number: an operation's regions one after the other, or a region's operations."""
    keys = {"op_then_region": ("op", "region"), "region_then_op": ("region", "op")}[how]
    return plan.withColumn("step", F.row_number().over(Window.orderBy(*keys)))


def waves(regions: list[int], slots: int) -> list[list[int]]:
    """Regions in waves of as many tasks as the cluster runs at once."""
    return [regions[k : k + slots] for k in range(0, len(regions), slots)]


def barrier(*frames: DataFrame) -> list[DataFrame]:
    """All inputs of an operation type are done before this returns: frames are computed and kept in the shared folder."""
    from copart.state import staged

    return [staged(f) for f in frames]
