"""A meter of disk access: block traces, sequential share, reuse, read times, and misses under a memory of given size.

A trace of accesses is (mode, node, seq, slice, block): what the memory is asked for. Reads are what the disk is asked for.
Two reads are adjacent if they are of the same table and slice, at the same block or the next.
"""

from __future__ import annotations

from collections import OrderedDict

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from copart.functions import oid as oids
from copart.placement import assign
from copart.state import ship_package


#: Accesses of a node that are simulated one after the other.
MOST = 5_000_000


def trace(accesses: DataFrame, regions: int, nodes: int = 4, per_block: int = 16, mode: str = "batched") -> DataFrame:
    """Trace of operations (seq, oid): drained region by region, or each at once in the order of coming."""
    region = oids.region("oid")
    rows = accesses.select("seq", region.alias("slice"), F.floor(oids.local("oid") / per_block).cast("long").alias("block"))
    order = ["slice", "seq"] if mode == "batched" else ["seq"]
    rows = rows.withColumn("node", assign("slice", regions, nodes))
    at = F.row_number().over(Window.partitionBy("node").orderBy(*order, "block"))
    return rows.select(F.lit(mode).alias("mode"), "node", at.cast("long").alias("seq"), "slice", "block")


# Reads. A drain reads its region's records and its queue from end to end and then the blocks of list tails that its inputs
# touch, in their order; immediate execution reads the record's and the list's block for each operation, unless it is the
# one read last. An access to what is in memory already is no read.


def reads(accesses: DataFrame, regions: int, nodes: int = 4, per_block: int = 16, per_list: int = 4, per_queue: int = 64, mode: str = "batched") -> DataFrame:
    """(mode, node, seq, tab, slice, block) of operations (seq, oid). tab: 0 records, 1 queue, 2 lists; seq: order on the node."""
    local = oids.local("oid")
    rows = accesses.select("seq", oids.region("oid").alias("slice"), local.alias("local")).withColumn("node", assign("slice", regions, nodes))
    block = lambda k: F.floor(F.col("local") / k).cast("long")
    if mode == "batched":
        runs = rows.groupBy("node", "slice").agg(F.max(block(per_block)).alias("last"), F.ceil(F.count(F.lit(1)) / per_queue).alias("queue"))
        out = runs.select("node", "slice", F.lit(0).alias("tab"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("last"))).alias("block"))
        out = out.union(runs.select("node", "slice", F.lit(1), F.explode(F.sequence(F.lit(0).cast("long"), F.col("queue") - 1))))
        out = out.union(rows.select("node", "slice", F.lit(2), block(per_list)).distinct())
        # In order of slice, table and block: slices follow each other, so numbers inside a slice go on from sums over slices.
        inside = F.row_number().over(Window.partitionBy("node", "slice").orderBy("tab", "block"))
        sizes = out.groupBy("node", "slice").agg(F.count(F.lit(1)).alias("__n"))
        before = sizes.select("node", "slice", F.coalesce(F.sum("__n").over(Window.partitionBy("node").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
        out = out.withColumn("__in", inside).join(before, ["node", "slice"]).withColumn("seq", F.col("__before") + F.col("__in"))
    else:
        both = F.explode(F.array(F.struct(F.lit(0).alias("tab"), block(per_block).alias("block")), F.struct(F.lit(2).alias("tab"), block(per_list).alias("block"))))
        out = rows.select("node", "seq", "slice", both.alias("r")).select("node", "seq", "slice", "r.tab", "r.block")
        held = lagged(out, ["node", "tab"], "seq", ["slice", "block"])
        out = held.filter(~F.coalesce((F.col("slice") == F.col("slice_before")) & (F.col("block") == F.col("block_before")), F.lit(False)))
        out = out.withColumn("seq", F.col("seq") * 4 + F.col("tab"))
    return out.select(F.lit(mode).alias("mode"), "node", "seq", "tab", "slice", "block")


def lagged(rows: DataFrame, key: list[str], order: str, columns: list[str], step: int = 1 << 30) -> DataFrame:
    """rows with the columns of the row before in their key, as name_before. Runs of `step` order numbers are looked at by
    themselves; a run's first row gets what the run before ended with, so no task sorts a whole key."""
    rows = rows.withColumn("__run", F.floor(F.col(order) / step))
    inside = Window.partitionBy(*key, "__run").orderBy(order)
    last = rows.groupBy(*key, "__run").agg(F.max_by(F.struct(*columns), order).alias("__last"))
    last = last.select(*key, "__run", F.lag("__last").over(Window.partitionBy(*key).orderBy("__run")).alias("__last"))
    rows = rows.withColumn("__here", F.lag(F.struct(*columns)).over(inside)).join(last, [*key, "__run"])
    before = F.coalesce("__here", "__last")
    return rows.select("*", *(before[c].alias(f"{c}_before") for c in columns)).drop("__run", "__here", "__last")


def _adjacent(rows: DataFrame) -> DataFrame:
    """reads with a flag: the read goes on where the one before on the node ended."""
    rows = lagged(rows, ["mode", "node"], "seq", ["tab", "slice", "block"])
    same = (F.col("tab") == F.col("tab_before")) & (F.col("slice") == F.col("slice_before"))
    return rows.withColumn("next", F.coalesce(same & F.col("block").between(F.col("block_before"), F.col("block_before") + 1), F.lit(False)))


def seq_share(rows: DataFrame) -> DataFrame:
    """(mode, n_reads, n_seq, pct) of reads."""
    got = _adjacent(rows).groupBy("mode").agg(F.count(F.lit(1)).alias("n_reads"), F.sum(F.col("next").cast("long")).alias("n_seq"))
    return got.withColumn("pct", F.round(100.0 * F.col("n_seq") / F.col("n_reads"), 4))


def reuse(rows: DataFrame, n_ops: int) -> DataFrame:
    """(mode, n_access, n_reads, reuse): each operation uses a record and a list; uses for each block read."""
    got = rows.groupBy("mode").agg(F.lit(2 * n_ops).cast("long").alias("n_access"), F.count(F.lit(1)).alias("n_reads"))
    return got.withColumn("reuse", F.round(F.col("n_access") / F.col("n_reads"), 4))


def latency_histogram(rows: DataFrame, bin_ms: float = 1.0, seek_ms: float = 9.0, block_bytes: int = 4096, rate: float = 30e6) -> DataFrame:
    """(mode, bin_ms, n_reads, pct): adjacent reads cost the transfer, others a seek as well."""
    ms = F.when(F.col("next"), 0.0).otherwise(seek_ms) + F.lit(block_bytes / rate * 1000)
    got = _adjacent(rows).groupBy("mode", F.floor(ms / bin_ms).cast("int").alias("bin_ms")).agg(F.count(F.lit(1)).alias("n_reads"))
    total = F.sum("n_reads").over(Window.partitionBy("mode"))
    return got.withColumn("pct", F.round(100.0 * F.col("n_reads") / total, 4))


def lru(blocks, capacity: int) -> int:
    held: OrderedDict = OrderedDict()
    misses = 0
    for b in blocks:
        if b in held:
            held.move_to_end(b)
        else:
            misses += 1
            held[b] = None
            if len(held) > capacity:
                held.popitem(last=False)
    return misses


def lru_misses(rows: DataFrame, capacities: list[int], sample: int | None = None, most: int = MOST) -> DataFrame:
    """(mode, capacity, misses) of a memory of so many blocks a node.

    Exact for sample 1, one ordered pass a node. For long traces: blocks whose hash falls into one of `sample` parts,
    with a memory that is smaller by as much, scaled back; by default as many parts as keep a node's trace below `most`.
    """
    ship_package(rows.sparkSession)
    if sample is None:
        longest = rows.groupBy("mode", "node").count().agg(F.max("count")).first()[0] or 0
        sample = max(1, -(-longest // most))
    if sample > 1:
        rows = rows.filter(F.pmod(F.xxhash64("slice", "block"), F.lit(sample)) == 0)

    def simulate(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq")
        blocks = list(zip(pdf["slice"], pdf["block"], strict=True))
        return pd.DataFrame({"mode": pdf["mode"].iloc[0], "capacity": capacities, "misses": [lru(blocks, max(1, c // sample)) * sample for c in capacities]})

    got = rows.groupBy("mode", "node").applyInPandas(simulate, "mode string, capacity int, misses long")
    return got.groupBy("mode", "capacity").agg(F.sum("misses").alias("misses"))
