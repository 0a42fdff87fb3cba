"""Acquisition: visited check, schedule, frontiers, importance order, refresh."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from copart import registry
from copart.model import TableGroup
from copart.state import staged


def mark_visited(group: TableGroup, known: DataFrame | None, urls: DataFrame, url_col: str = "target") -> tuple[DataFrame, DataFrame]:
    """(urls with a flag `seen`, registry rows to append). A later use of a URL inside the batch is seen as well."""
    found = registry.resolve(group, known, urls, url_col)
    first = found.new_keys.select("oid", F.col("first_seq").alias("__first"))
    rows = found.resolved.join(first, "oid", "left").withColumn("seen", F.col("__first").isNull() | (F.col("seq") > F.col("__first")))
    return rows.drop("__first"), found.new_keys


def schedule(new_keys: DataFrame) -> DataFrame:
    """(target, first_seq, region, rank_in_region): unseen URLs in the order of their discovery inside a region."""
    rank = F.row_number().over(Window.partitionBy("region").orderBy("first_seq", "key_text"))
    return new_keys.select(F.col("key_text").alias("target"), "first_seq", "region", rank.alias("rank_in_region"))


def bfs(edges: DataFrame, seeds: DataFrame, max_depth: int = 100) -> DataFrame:
    """(node, depth): frontiers from seeds (node); one join and one anti join a level, until a frontier is empty."""
    edges = staged(edges.select("src", "dst"))
    frontier = staged(seeds.select("node").distinct().withColumn("depth", F.lit(0)))
    reached = frontier
    for depth in range(1, max_depth + 1):
        step = edges.join(frontier, edges["src"] == frontier["node"]).select(F.col("dst").alias("node")).distinct()
        frontier = staged(step.join(reached.select("node"), "node", "left_anti").withColumn("depth", F.lit(depth)))
        if frontier.isEmpty():
            break
        reached = staged(reached.union(frontier))
    return reached


def next_by_score(frontier: DataFrame, scores: DataFrame, k: int, key: str = "target") -> DataFrame:
    """The k most important of the frontier, ties by name; a URL without a score has 0."""
    rows = frontier.join(scores, key, "left").withColumn("score", F.coalesce("score", F.lit(0)))
    return rows.orderBy(F.desc("score"), key).limit(k)


def store(pages: DataFrame, path: str) -> None:
    """The raw page store: compressed, by region of the id."""
    pages.write.mode("append").option("compression", "zstd").parquet(path)


def refresh(hits: DataFrame, new_docs: DataFrame, new_hits: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Hits after documents were fetched again: the old hits of those go, the new ones come, in any order.

    new_docs may name a document several times, with a `seq`; only hits of the latest fetch count.
    """
    last = new_docs.groupBy(id_col).agg(F.max("seq").alias("__last"))
    fresh = new_hits.join(last, id_col).filter(F.col("fetch") == F.col("__last")).drop("fetch", "__last")
    return hits.join(last.select(id_col), id_col, "left_anti").unionByName(fresh)
