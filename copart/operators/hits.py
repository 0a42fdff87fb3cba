"""Hit lists: word to the documents and places where it occurs, with a score field filled later."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copart import registry, storage
from copart.functions import text
from copart.model import TableGroup
from copart.operators import stored
from copart.store import GroupStore

WORDS = TableGroup("word", 64)


def inputs(tokens: DataFrame) -> DataFrame:
    """(doc_id, word, positions, seq): one operation for each word of each document, combined before it is routed."""
    at = F.sort_array(F.collect_list(F.col("pos").cast("int")))
    return tokens.groupBy("doc_id", "word").agg(at.alias("positions"), F.min("seq").alias("seq"))


def build(group: TableGroup, known: DataFrame | None, occurrences: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(hits, registry rows to append). hits: (region, word_oid, doc_id, positions, score)."""
    found = registry.resolve(group, known, occurrences, "word")
    return listed(found.resolved), found.new_keys


def listed(resolved: DataFrame) -> DataFrame:
    """Hits of occurrences whose words have ids."""
    return resolved.select(*registry.place(resolved), F.col("oid").alias("word_oid"), "doc_id", "positions", F.lit(None).cast("long").alias("score"))


def of_documents(docs: DataFrame, group: TableGroup = WORDS, text_col: str = "text", id_col: str = "doc_id") -> tuple[DataFrame, DataFrame]:
    return build(group, None, inputs(text.tokens(docs, text_col, id_col)))


def queue_inputs(tokens: DataFrame, group: TableGroup = WORDS) -> DataFrame:
    """Inputs of stored.hit_build."""
    return stored.named(group, inputs(tokens), "word").select("region", "seq", "key_hash", "key_text", "doc_id", "positions")


def store(spark: SparkSession, group: TableGroup = WORDS) -> GroupStore:
    """Empty hit lists."""
    tables = {"keys": spark.createDataFrame([], stored.KEYS), "hits": spark.createDataFrame([], "region int, word_oid long, doc_id long, positions array<int>, score long")}
    return GroupStore(spark, group, sort={"keys": ["key_hash", "key_text"], "hits": ["word_oid", "doc_id"]}).create(tables, appends=("hits",))


def filled(spark: SparkSession, docs: DataFrame, cuts: list[int], group: TableGroup = WORDS) -> GroupStore:
    """Empty hit lists and the full queue of hit_build for them. Documents come in runs of ids that end before each cut, so
    what is on its way at once is a run; texts meet by id before they become rows."""
    out = store(spark, group)
    out.sort["hit_build"] = ["key_text", "seq"]
    for low, high in storage.spans(cuts):
        part = storage.between(docs, "doc_id", low, high)
        out.enqueue("hit_build", queue_inputs(text.tokens(part.repartition("doc_id")), group))
    return out


def lexicon(tokens: DataFrame, group: TableGroup = WORDS, known: DataFrame | None = None) -> DataFrame:
    """(word, region, oid, first_seq, n_tokens)."""
    count = tokens.groupBy("word").agg(F.min("seq").alias("seq"), F.count(F.lit(1)).alias("n_tokens"))
    return registry.resolve(group, known, count, "word").resolved.select("word", "region", "oid", F.col("seq").alias("first_seq"), "n_tokens")
