"""Rates, growth, balance, traffic and their comparisons."""

from __future__ import annotations

import os
import re
import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass
class Run:
    """One measured run: operations, wall and CPU seconds, and bytes through queues."""

    name: str
    ops: int = 0
    seconds: float = 0.0
    cpu_seconds: float = 0.0
    os_seconds: float = 0.0  # of those, in the operating system
    cores: int = 1
    busy: dict[str, float] = field(default_factory=dict)  # share of each executor's cores that ran tasks
    bytes_in: int = 0
    bytes_out: int = 0
    notes: dict = field(default_factory=dict)


@contextmanager
def measured(name: str, ops: int, cores: int, spark: SparkSession | None = None):
    """Wall time, CPU time of the driver's process tree and, with a session, how busy each executor was."""
    run, before, start, tasks = Run(name, ops, cores=cores), _cpu(), time.perf_counter(), executor_ms(spark)
    yield run
    run.seconds, after = time.perf_counter() - start, _cpu()
    run.cpu_seconds, run.os_seconds = sum(after) - sum(before), after[1] - before[1]
    if spark is not None and not tasks:
        run.busy["local"] = cpu(run)  # one machine: its process tree is the node
    for node, (n, ms) in executor_ms(spark).items():
        run.busy[node] = min(1.0, (ms - tasks.get(node, (n, 0))[1]) / 1000 / max(run.seconds * n, 1e-9))


def executor_ms(spark: SparkSession | None) -> dict[str, tuple[int, int]]:
    """Cores and milliseconds of tasks so far of each executor, as Spark's own status store has them; it has none for a local
    master, whose duration there is the application's."""
    if spark is None or re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        return {}
    found = spark.sparkContext._jsc.sc().statusStore().executorList(True)
    every = [found.apply(k) for k in range(found.size())]
    return {e.id(): (max(1, e.totalCores()), e.totalDuration()) for e in every if e.totalCores()}


def _cpu() -> tuple[float, float]:
    """User and system CPU seconds of this process and all below it, JVM included."""
    tick, parent, used = os.sysconf("SC_CLK_TCK"), {}, {}
    for pid in filter(str.isdigit, os.listdir("/proc")):
        try:
            with open(f"/proc/{pid}/stat") as f:
                rest = f.read().rpartition(")")[2].split()
        except OSError:
            continue
        own = [int(x) / tick for x in rest[11:15]]
        parent[int(pid)], used[int(pid)] = int(rest[1]), (own[0] + own[2], own[1] + own[3])
    top, user, system = os.getpid(), 0.0, 0.0
    for pid in used:
        at = pid
        while at not in (top, 0) and at in parent:
            at = parent[at]
        if at == top:
            user, system = user + used[pid][0], system + used[pid][1]
    return user, system


def rate(run: Run, nodes: int = 1) -> float:
    """Operations a second and node."""
    return run.ops / max(run.seconds, 1e-9) / nodes


def cpu(run: Run) -> float:
    return min(1.0, run.cpu_seconds / max(run.seconds * run.cores, 1e-9))


def application_cpu(run: Run) -> float:
    """CPU share without what the operating system used."""
    return min(1.0, (run.cpu_seconds - run.os_seconds) / max(run.seconds * run.cores, 1e-9))


def idle(run: Run) -> float:
    return 1 - cpu(run)


def idle_by_node(run: Run) -> dict[str, float]:
    """Share of each executor's cores without a task."""
    return {node: 1 - share for node, share in run.busy.items()}


def queue_bytes(store, op: str, run: Run) -> Run:
    """What an operation's waiting inputs take on disk: written once and read once."""
    queue = store.queues.get(op)
    while queue:
        run.bytes_out += store.bytes_of(queue["table"])
        queue = queue.get("before")
    run.bytes_in = run.bytes_out
    return run


def compare(fast: Run, slow: Run) -> float:
    return rate(fast) / max(rate(slow), 1e-12)


def queue_overhead(run: Run, input_bytes: int) -> float:
    """Bytes written to and read from queue files for each byte that operations get."""
    return (run.bytes_in + run.bytes_out) / max(1, input_bytes)


def pressure(state_bytes: float, memory_bytes: float) -> float:
    return state_bytes / memory_bytes


def balance(df: DataFrame, key: str = "region", regions: int | None = None) -> DataFrame:
    """One row: filled parts, least, most, mean and deviation of their rows; with `regions` empty ones count as 0."""
    per = df.groupBy(key).agg(F.count(F.lit(1)).alias("n"))
    n = F.lit(float(regions)) if regions else F.count(F.lit(1)).cast("double")
    mean = F.sum("n") / n
    spread = F.sqrt(F.greatest(F.lit(0.0), F.sum(F.col("n").cast("double") * F.col("n")) / n - mean * mean))
    least = F.when(F.count(F.lit(1)) < (regions or 0), F.lit(0)).otherwise(F.min("n")) if regions else F.min("n")
    return per.agg(F.count(F.lit(1)).alias("n_regions"), least.cast("long").alias("min_n"), F.max("n").alias("max_n"), F.round(mean, 6).alias("mean_n"), F.round(spread, 6).alias("sd_n"))


def effectiveness(loads: DataFrame, nodes: int) -> DataFrame:
    """Mean over largest load of nodes (node, n): what n nodes do of n times one node's work."""
    return loads.agg((F.sum("n") / F.lit(float(nodes)) / F.max("n")).alias("eff"))


def traffic(rows: DataFrame, source: Column, target: Column) -> DataFrame:
    moved = F.sum((source != target).cast("long"))
    return rows.agg(F.count(F.lit(1)).alias("n_inputs"), moved.alias("n_moved")).withColumn("pct_moved", F.round(100.0 * F.col("n_moved") / F.col("n_inputs"), 4))


def bytes_per_object(df: DataFrame, col: str = "url") -> DataFrame:
    return df.agg(F.avg(F.octet_length(col)).alias("bytes_per_object"))


def growth(df: DataFrame, x: str, y: str, key: str) -> DataFrame:
    """Slope and squared correlation of y over x for each key."""
    return df.groupBy(key).agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))
