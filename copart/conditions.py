"""Whether the method suits a group: known scale, even hash, one region an operation, throughput before latency."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.model import Operation, TableGroup

EVEN = 1.5


def check(group: TableGroup, sliced: DataFrame, op: Operation | None = None, tables: dict[str, str] | None = None, latency_bound: bool = False) -> DataFrame:
    """One row: items, regions, largest over mean region, and a flag for each condition. sliced has a region column."""
    per = sliced.groupBy("region").agg(F.count(F.lit(1)).alias("n"))
    single = op is None or all((tables or {}).get(t) == op.group for t in (*op.reads, *op.writes))
    return per.agg(
        F.lit(group.name).alias("group_name"), F.sum("n").alias("n_items"), F.lit(group.regions).alias("n_regions"), (F.max("n") * group.regions / F.sum("n")).alias("max_over_mean")
    ).select("*", (F.col("max_over_mean") < EVEN).alias("even_ok"), (F.col("n_items") > 0).alias("scale_known"), F.lit(single).alias("single_region_ok"), F.lit(not latency_bound).alias("throughput_ok"))
