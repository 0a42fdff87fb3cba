"""Which node holds a region, for meters; Spark schedules the tasks itself."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def assign(region: Column | str, regions: int, nodes: int, weights: list[float] | None = None) -> Column:
    """Consecutive regions to a node, in proportion to the nodes' speeds."""
    region = F.col(region) if isinstance(region, str) else region
    if not weights:
        return F.floor(region.cast("long") * nodes / regions).cast("int")
    total, at, out = sum(weights), 0.0, F.lit(nodes - 1)
    bounds = [at := at + w / total * regions for w in weights]
    for node in range(nodes - 1, -1, -1):
        out = F.when(region < bounds[node], node).otherwise(out)
    return out.cast("int")


def rebalance(loads: DataFrame, nodes: int) -> list[tuple[int, int]]:
    """(region, node): the heaviest region first to the node with the least load. loads: (region, load), one row a region."""
    load, out = [0.0] * nodes, []
    for r in loads.select("region", "load").orderBy(F.desc("load"), "region").collect():  # regions, not data
        node = min(range(nodes), key=lambda k: (load[k], k))
        load[node] += r["load"]
        out.append((r["region"], node))
    return sorted(out)
