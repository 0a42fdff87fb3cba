"""Lookups over hit lists. Hits here are (word, doc_id, n_hits or positions, score)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def word(hits: DataFrame, wanted: str, min_score: int | None = None) -> DataFrame:
    """Documents of one word; the filters on word and score reach the scan."""
    rows = hits.filter(F.col("word") == wanted)
    return rows if min_score is None else rows.filter(F.col("score") >= min_score)


def any_of(hits: DataFrame, words: list[str], k: int | None = None, min_score: int | None = None) -> DataFrame:
    """(doc_id, n_words, n_hits), most hits first, ties by document; the k best if k is given."""
    rows = hits.filter(F.col("word").isin(words))
    rows = rows if min_score is None else rows.filter(F.col("score") >= min_score)
    out = rows.groupBy("doc_id").agg(F.countDistinct("word").alias("n_words"), F.sum("n_hits").alias("n_hits"))
    return out if k is None else out.orderBy(F.desc("n_hits"), "doc_id").limit(k)


def all_of(hits: DataFrame, words: list[str], min_score: int | None = None) -> DataFrame:
    return any_of(hits, words, min_score=min_score).filter(F.col("n_words") == len(set(words)))


def phrase(places: DataFrame, words: list[str]) -> DataFrame:
    """(doc_id, n_occurrences) of words in a row. places: (word, doc_id, pos)."""
    out = places.filter(F.col("word") == words[0]).select("doc_id", F.col("pos").alias("at"))
    for k, w in enumerate(words[1:], 1):
        after = places.filter(F.col("word") == w).select("doc_id", (F.col("pos") - k).alias("at"))
        out = out.join(after, ["doc_id", "at"])
    return out.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_occurrences"))


def batch(queries: DataFrame, hits: DataFrame, mode: str = "any", k: int = 3) -> DataFrame:
    """(query_id, doc_id, n_words, rk): many queries drained together. queries: (query_id, word), words distinct.

    Queries meet hit lists at the word, in the word's region; the k best documents of a query share the most words
    with it, ties by document. A bounded number of queries against all lists: rows are hits of asked words.
    """
    found = queries.join(hits.select("word", "doc_id"), "word").groupBy("query_id", "doc_id").agg(F.count(F.lit(1)).alias("n_words"))
    if mode == "all":
        size = queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("__size"))
        found = found.join(size, "query_id").filter(F.col("n_words") == F.col("__size")).drop("__size")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("n_words"), "doc_id"))
    return found.withColumn("rk", rank).filter(F.col("rk") <= k)
