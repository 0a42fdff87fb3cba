"""Shards by jump consistent hashing, with DataFrame functions only.

A key's jumps are a pseudo-random ascending sequence that doesn't depend on the number of shards; its shard is the
last jump below that number. So one shard more takes rows only into itself, and no table of the ring is kept.

A null key is hashed as the key 0. Null text counts no bytes. Repeated rows, and keys that hold a third of all rows,
share a shard by the law, but their places are dealt by input partition, so no task gathers them. Columns of the
input other than the key and the text aren't read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from copart.llm.common import staged, table

SHARDS = 40
#: Fixed values of the method: the multiplier of its linear congruential generator, and 2**64, 2**33, 2**31.
MULTIPLIER, WORD, HIGH, UNIT = 2862933555777941757, 18446744073709551616, 8589934592, 2147483648


def jump_shards(key: str, *counts: int) -> Column:
    """A struct that has a long column's shard among n shards as field n<n>, for each n of counts."""
    most = max(counts)
    start = f"named_struct('s', cast(pmod(cast(coalesce({key}, 0) as decimal(20,0)), {WORD}BD) as decimal(20,0)), 'b', -1L, 'j', 0L" + "".join(f", 'n{n}', 0" for n in counts) + ")"
    seed = f"cast(pmod(cast(x.s * {MULTIPLIER}BD as decimal(38,0)) + 1BD, {WORD}BD) as decimal(20,0))"
    jump = f"cast(floor((x.j + 1) * ({UNIT}D / cast((({seed}) div {HIGH}BD) + 1 as double))) as bigint)"
    kept = "".join(f", 'n{n}', if(x.j < {n}, cast(x.j as int), x.n{n})" for n in counts)
    step = f"if(x.j >= {most}, x, named_struct('s', {seed}, 'b', x.j, 'j', {jump}{kept}))"
    found = f"aggregate(sequence(1, {most}), {start}, (x, i) -> {step})"
    return F.expr(found)


def shard(df: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot, grown_shard): slot is a row's place in its shard, gapless from 0.

    Places follow input partitions: rows are numbered inside (partition, shard), and counts of these, one row for
    each partition and shard, are summed up to where each begins.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = df.select(
        F.col(id_col).cast("long").alias("doc_id"), (F.octet_length(text) + F.lit(16)).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"),
        F.spark_partition_id().alias("__part"), F.monotonically_increasing_id().alias("__row"),
    ).withColumn("__found", jump_shards("doc_id", shards, shards + 1))
    rows = rows.select("*", F.col(f"__found.n{shards}").alias("shard"), F.col(f"__found.n{shards + 1}").alias("grown_shard")).drop("__found")
    rows = staged(rows)
    counts = rows.groupBy("__part", "shard").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.partitionBy("shard").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    begins = counts.select("__part", "shard", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__begin"))
    inside = F.row_number().over(Window.partitionBy("__part", "shard").orderBy("__row"))
    placed = rows.withColumn("__inside", inside).join(begins, ["__part", "shard"])
    return placed.select("doc_id", "size", "text_crc32", "shard", (F.col("__begin") + F.col("__inside") - 1).cast("long").alias("slot"), "grown_shard")


def write_shards(df: DataFrame, path: str, shards: int = SHARDS, key: str = "doc_id") -> None:
    """Writes whole rows into one folder a shard; large shards are split into several files."""
    to = jump_shards(key, shards)[f"n{shards}"]
    df.withColumn("shard", to).repartition(F.col("shard"), F.pmod(F.xxhash64(*df.columns[:2]), F.lit(8))).write.partitionBy("shard").parquet(path)


def op2_sharding(spark, sf_dir: str) -> DataFrame:
    out = shard(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")
