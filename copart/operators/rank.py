"""Scores from the link graph: random-walk rank, hubs and authorities, votes, and increments on an active set.

Exact mode works in integers of 1e-12 with whole divisions, so results don't depend on the order of sums. Each step is
one join on edges that stay put and one aggregate to the targets, summed before they are routed. Edges, nodes and
scores are bucketed by the node that they are joined on, as many buckets as shuffles have partitions, so the sums on
their way to the targets are the only exchange of a step.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.state import shared_dir, staged

UNIT = 10**12


def kept(df: DataFrame, by: str, deal: bool = True) -> DataFrame:
    """df, written once as a table that is bucketed by a column, under a new name in the shared folder. deal=False: it is
    partitioned so already."""
    spark, name = df.sparkSession, f"cp_rank_{uuid.uuid4().hex}"
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = df.repartition(parts, by) if deal else df
    rows.write.format("parquet").bucketBy(parts, by).sortBy(by).option("path", f"{shared_dir(spark)}/{name}").saveAsTable(name)
    return spark.table(name)


def prepare(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(nodes, edges with the source's number of links), both kept by node."""
    edges = edges.select("src", "dst")
    out = edges.groupBy("src").agg(F.count(F.lit(1)).alias("outdeg"))
    edges = kept(edges.join(out, "src"), "src")
    return kept(edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct(), "node"), edges


def delta(old: DataFrame, new: DataFrame) -> DataFrame:
    """One row: overall change, its squares, the largest, and how many nodes changed."""
    both = old.select("node", F.col("score").alias("a")).join(new.select("node", F.col("score").alias("b")), "node")
    d = F.abs(F.col("b") - F.col("a"))
    return both.agg(F.sum(d).alias("sum_abs"), F.sum((d.cast("double")) ** 2).alias("sum_sq"), F.max(d).alias("max_abs"), F.sum((d > 0).cast("long")).alias("n_changed"))


def _step(nodes, edges, scores, damping, exact, dangling, start, n):
    if exact:
        share = F.expr("score div outdeg")
        got = edges.join(scores, edges["src"] == scores["node"]).groupBy(F.col("dst").alias("node")).agg(F.sum(share).alias("got"))
        d = round(damping * 100)
        return nodes.join(got, "node", "left").select("node", F.expr(f"({100 - d} * {UNIT} + {d} * coalesce(got, 0)) div 100").alias("score"))
    got = edges.join(scores, edges["src"] == scores["node"]).groupBy(F.col("dst").alias("node")).agg(F.sum(F.col("score") / F.col("outdeg")).alias("got"))
    rows = nodes.join(got, "node", "left").join(start, "node")
    if dangling == "redistribute":
        ends = scores.join(edges.select(F.col("src").alias("node")).distinct(), "node", "left_anti")
        rows = rows.crossJoin(F.broadcast(ends.agg(F.coalesce(F.sum("score"), F.lit(0.0)).alias("lost"))))  # one row
    else:
        rows = rows.withColumn("lost", F.lit(0.0))
    return rows.select("node", ((1 - damping) * F.col("start") + damping * (F.coalesce("got", F.lit(0.0)) + F.col("lost") * F.col("start") / n)).alias("score"))


def pagerank(edges: DataFrame, damping: float = 0.85, iters: int = 10, tol: float | None = None, exact: bool = True, dangling: str = "drop", start: DataFrame | None = None, keep: int = 3) -> DataFrame:
    """(node, score). start: (node, start), weights of the random jump that sum to the number of nodes (double mode).

    Lineage is cut every `keep` steps; with a tolerance the loop ends when the mean change falls below it.
    """
    nodes, edges = prepare(edges)
    n = None if exact else nodes.count()
    first = F.lit(UNIT).cast("long") if exact else F.lit(1.0)
    jump = nodes.withColumn("start", F.lit(1.0)) if start is None else nodes.join(start, "node", "left").select("node", F.coalesce("start", F.lit(0.0)).alias("start"))
    scores = nodes.withColumn("score", first)
    for k in range(1, iters + 1):
        new = _step(nodes, edges, scores, damping, exact, dangling, jump, n)
        new = kept(new, "node", False) if tol is not None or k % keep == 0 else new
        if tol is not None:
            change = delta(scores, new).first()
            if (change["sum_abs"] or 0) < tol * (n or nodes.count()):
                return new
        scores = new
    return scores


def pagerank_changes(edges: DataFrame, iters: int, damping: float = 0.85) -> DataFrame:
    """(iteration, sum_abs, max_abs, n_changed) of each exact step."""
    nodes, edges = prepare(edges)
    now, out = nodes.withColumn("score", F.lit(UNIT).cast("long")), None
    for k in range(1, iters + 1):
        new = kept(_step(nodes, edges, now, damping, True, "drop", None, None), "node", False)
        change = delta(now, new).select(F.lit(k).alias("iteration"), "sum_abs", "max_abs", "n_changed")
        now, out = new, change if out is None else out.union(change)
    return out


def hits(edges: DataFrame, iters: int = 5, norm: str = "max", scale: int = 10**6, keep: int = 2) -> DataFrame:
    """(kind, node, score): hubs point at authorities. norm max: integers up to `scale`; l1, l2: doubles."""
    edges = staged(edges.select("src", "dst"))
    exact = norm == "max"
    hub = edges.select(F.col("src").alias("node")).distinct().withColumn("score", F.lit(scale).cast("long") if exact else F.lit(1.0))

    def half(scores: DataFrame, at: str, to: str) -> DataFrame:
        got = edges.join(scores, edges[at] == scores["node"]).groupBy(F.col(to).alias("node")).agg(F.sum("score").alias("score"))
        total = {"max": F.max("score"), "l1": F.sum("score"), "l2": F.sqrt(F.sum(F.col("score") * F.col("score")))}[norm]
        got = got.crossJoin(F.broadcast(got.agg(total.alias("total"))))  # one row
        return got.select("node", F.expr(f"score * {scale} div greatest(total, 1)").cast("long").alias("score") if exact else (F.col("score") / F.col("total")).alias("score"))

    for k in range(1, iters + 1):
        authority = half(hub, "src", "dst")
        hub = half(authority, "dst", "src")
        if k % keep == 0 and k < iters:
            hub = staged(hub)
    return hub.select(F.lit("hub").alias("kind"), "node", "score").union(authority.select(F.lit("authority").alias("kind"), "node", "score"))


def votes(edges: DataFrame, init: DataFrame, decay: int = 80, iters: int = 5, score_cols: tuple[str, ...] = ("score",), keep: int = 3) -> DataFrame:
    """Weighted propagation of our own: each step a node gives its votes to its links in proportion to their weights.

    edges: (src, dst, weight); init: (node, columns of integers). A node's next votes are `decay` per cent of what it
    got. Several columns of votes go along together.
    """
    total = edges.groupBy("src").agg(F.sum("weight").alias("total"))
    edges = kept(edges.join(total, "src"), "src")
    now = init = kept(init, "node")
    for k in range(1, iters + 1):
        given = edges.join(now, edges["src"] == now["node"])
        got = given.groupBy(F.col("dst").alias("node")).agg(*(F.sum(F.expr(f"{c} * weight div total")).alias(f"__{c}") for c in score_cols))
        now = init.select("node").join(got, "node", "left").select("node", *(F.expr(f"coalesce(__{c}, 0) * {decay} div 100").cast("long").alias(c) for c in score_cols))
        now = kept(now, "node", False) if k % keep == 0 else now
    return now


def propagate(edges: DataFrame, seeds: DataFrame, eps: int = 1000, damping: int = 85, steps: int | None = None) -> DataFrame:
    """(node, total_inc): increments (node, inc) flow on while they reach eps; only touched nodes join the edges."""
    _, edges = prepare(edges)
    active = staged(seeds.select("node", F.col("inc").cast("long").alias("inc")))
    total, k = active, 0
    while steps is None or k < steps:
        sent = active.filter(F.col("inc") >= eps).join(edges, active["node"] == edges["src"])
        active = staged(sent.groupBy(F.col("dst").alias("node")).agg(F.sum(F.expr(f"inc * {damping} div 100 div outdeg")).alias("inc")).filter("inc > 0"))
        k += 1
        if active.isEmpty():
            break
        total = staged(total.union(active).groupBy("node").agg(F.sum("inc").alias("inc")))
    return total.groupBy("node").agg(F.sum("inc").alias("total_inc"))
