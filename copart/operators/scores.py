"""Scores of documents, fetched for every hit and written into the hit's field: a chain over two groups."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.functions import hashing
from copart.model import TableGroup
from copart.operators.stored import NO_SCORE
from copart.store import GroupStore

#: A hit's address: stable when lists are compacted.
ADDRESS = ["region", "word_oid", "doc_id"]


def query_inputs(hits: DataFrame, regions: int) -> DataFrame:
    """(region, doc_id, hit_addr): one lookup a hit, routed to the region of its document."""
    doc_region = hashing.region_of(hashing.key_hash(F.col("doc_id").cast("string")), regions)
    return hits.select(doc_region.alias("region"), "doc_id", F.struct(*ADDRESS).alias("hit_addr"))


def queue_inputs(hits: DataFrame, regions: int, seq: int = 0) -> DataFrame:
    """Inputs of stored.score_query: a hit's document, routed, and the hit's address."""
    doc_region = hashing.region_of(hashing.key_hash(F.col("doc_id").cast("string")), regions)
    return hits.select(doc_region.alias("region"), F.lit(seq).cast("long").alias("seq"), "doc_id", F.struct("region", "word_oid").alias("address"))


def store(scores: DataFrame, group: TableGroup) -> GroupStore:
    """Scores (doc_id, score), sliced by the document."""
    region = hashing.region_of(hashing.key_hash(F.col("doc_id").cast("string")), group.regions)
    return GroupStore(scores.sparkSession, group, sort={"scores": ["doc_id"]}).create({"scores": scores.select(region.alias("region"), "doc_id", "score")})


def query(scores: DataFrame, batch: DataFrame) -> DataFrame:
    """(hit_addr, score, seq): inputs of the fill. scores: (doc_id, score); missing ones are NO_SCORE."""
    return batch.join(scores.select("doc_id", "score"), "doc_id", "left").select("hit_addr", F.coalesce("score", F.lit(NO_SCORE)).cast("long").alias("score"))


def fill(hits: DataFrame, batch: DataFrame) -> DataFrame:
    """hits with the score of the latest input of each address; hits without one keep theirs. batch: (hit_addr, score[, seq])."""
    rows = batch.select("hit_addr.*", F.col("score").alias("__score"), (F.col("seq") if "seq" in batch.columns else F.lit(0)).alias("__seq"))
    last = rows.groupBy(*ADDRESS).agg(F.max_by("__score", "__seq").alias("__score"))
    return hits.join(last, ADDRESS, "left").withColumn("score", F.coalesce("__score", "score")).drop("__score")


def chain(hits: DataFrame, scores: DataFrame, regions: int) -> DataFrame:
    """Query, then fill, through their queues."""
    return fill(hits, query(scores, query_inputs(hits, regions)))


def direct(hits: DataFrame, scores: DataFrame) -> DataFrame:
    """The same by one join on the document, for when nothing else waits in the queues."""
    found = scores.select("doc_id", F.col("score").alias("__score"))
    return hits.join(found, "doc_id", "left").withColumn("score", F.coalesce("__score", F.lit(NO_SCORE)).cast("long")).drop("__score")
