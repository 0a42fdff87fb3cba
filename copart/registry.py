"""Names to object ids, region by region: look up by hash, verify by name, register what is new.

A registry is (region, key_hash, key_text, oid, first_seq). A hash only narrows the search; a name is the same only if
its text is. New names of a region get the next local numbers in order of their first use, so ids don't depend on how
inputs are cut into batches, as long as batches are runs of the order number.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from copart.functions import hashing
from copart.functions import oid as oids
from copart.model import REGISTRY, TableGroup

NAME = ["region", "key_hash", "key_text"]


def place(rows: DataFrame) -> list[str]:
    """The columns that say where a row lies: its region, and the region's slot if it comes from a store's files."""
    return ["slot", "region"] if "slot" in rows.columns else ["region"]


@dataclass
class Resolution:
    resolved: DataFrame  # the batch with region, key_hash, key_text and oid
    new_keys: DataFrame  # registry rows to append


def empty(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], REGISTRY)


def hashed(group: TableGroup, batch: DataFrame, key_col: str) -> DataFrame:
    """The batch with region, hash and text of its keys; inputs from a store's queue have them."""
    if {"slot", *NAME} <= set(batch.columns):
        return batch
    h = hashing.key_hash(F.col(key_col), group.mode, group.hash_bits)
    rows = batch.withColumn("key_hash", h).withColumn("key_text", F.col(key_col))
    return rows.withColumn("region", hashing.region_of("key_hash", group.regions, group.how, group.hash_bits))


def lookup(group: TableGroup, registry: DataFrame, batch: DataFrame, key_col: str) -> DataFrame:
    """The batch with the oid of each key, null if it isn't registered."""
    return hashed(group, batch, key_col).join(registry.select(*NAME, "oid"), NAME, "left")


def allocate(new: DataFrame, registry: DataFrame | None) -> DataFrame:
    """Registry rows for new (region, key_hash, key_text, first_seq)."""
    at = place(new)
    local = F.row_number().over(Window.partitionBy(*at).orderBy("first_seq", "key_text"))
    if registry is None:
        return new.select(*at, *NAME[1:], oids.pack("region", local).alias("oid"), "first_seq")
    last = registry.groupBy(*at).agg(F.max(oids.local("oid")).alias("__last"))
    rows = new.withColumn("__local", local).join(last, at, "left")
    return rows.select(*at, *NAME[1:], oids.pack("region", F.col("__local") + F.coalesce("__last", F.lit(0))).alias("oid"), "first_seq")


def resolve(group: TableGroup, registry: DataFrame | None, batch: DataFrame, key_col: str, seq_col: str = "seq") -> Resolution:
    """Ids of all keys of the batch; keys met for the first time are registered. Null keys are left out."""
    rows = hashed(group, batch.filter(F.col(key_col).isNotNull()), key_col)
    new = register(registry, rows, seq_col)
    known = new if registry is None else registry.select(*new.columns).unionByName(new)
    return Resolution(verified(known, rows), new)


def register(registry: DataFrame | None, rows: DataFrame, seq_col: str = "seq") -> DataFrame:
    """Registry rows for the names of hashed rows that the registry doesn't have."""
    name = [*place(rows), *NAME[1:]]
    first = rows.groupBy(*name).agg(F.min(seq_col).alias("first_seq"))
    new = first if registry is None else first.join(registry.select(*name), name, "left_anti")
    return allocate(new, registry)


def verified(registry: DataFrame, rows: DataFrame) -> DataFrame:
    """Hashed rows with the oid of their name, found by hash and verified by text."""
    name = [*place(rows), *NAME[1:]]
    return rows.join(registry.select(*name, "oid"), name)


def candidates(registry: DataFrame) -> DataFrame:
    """Hashes that more than one name shares, with their ids."""
    return registry.groupBy("region", "key_hash").agg(F.sort_array(F.collect_set("oid")).alias("oids")).filter(F.size("oids") > 1)


def by_oid(registry: DataFrame, wanted: Column) -> DataFrame:
    """Rows of one oid; its region is in it, so other slices are pruned."""
    return registry.filter((F.col("oid") == wanted) & (F.col("region") == oids.region(wanted)))


def name_of(registry: DataFrame, ids: DataFrame, col: str = "oid") -> DataFrame:
    rows = ids.withColumn("region", oids.region(col))
    names = registry.select("region", F.col("oid").alias("__oid"), "key_text")
    return rows.join(names, (rows["region"] == names["region"]) & (F.col(col) == F.col("__oid")), "left").select(rows["*"], "key_text")


def info_of(object_info: DataFrame, ids: DataFrame, col: str = "oid") -> DataFrame:
    rows = ids.withColumn("region", oids.region(col)).withColumn("__oid", F.col(col)).select("region", "__oid")
    return rows.join(object_info.withColumnRenamed("oid", "__oid"), ["region", "__oid"], "left").withColumnRenamed("__oid", "oid")


def object_info(registry: DataFrame, n_in: DataFrame | None = None, n_out: DataFrame | None = None) -> DataFrame:
    """One record an object: first use, counts of its lists (oid, n)."""
    out = registry.select("region", "oid", "first_seq", F.lit("known").alias("state"), F.lit(None).cast("long").alias("score"))
    for name, counts in (("n_in", n_in), ("n_out", n_out)):
        if counts is None:
            out = out.withColumn(name, F.lit(0).cast("long"))
        else:
            out = out.join(counts.select("oid", F.col("n").alias(name)), "oid", "left").withColumn(name, F.coalesce(name, F.lit(0)))
    return out.select("region", "oid", "first_seq", "state", "score", "n_in", "n_out")
