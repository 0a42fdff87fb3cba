"""Groups of co-sliced tables on disk: one bucket file a region, versions behind a pointer, chunked and packed lists."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from copart.functions import oid as oids
from copart.model import TableGroup
from copart.state import shared_dir


def slots(spark: SparkSession, regions: int) -> DataFrame:
    """(region, slot): the least int that Spark's bucket function sends to bucket `region`, so a bucket file is a region."""
    tried = max(64, int(regions * (regions.bit_length() + 8)))
    while True:
        found = spark.range(tried).select(F.col("id").cast("int").alias("slot"))
        found = found.groupBy(F.pmod(F.hash("slot"), F.lit(regions)).alias("region")).agg(F.min("slot").alias("slot"))
        if found.count() == regions:
            return found
        tried *= 2


def with_slot(df: DataFrame, regions: int) -> DataFrame:
    """df with the slot of its region; the map has `regions` <= 2^20 rows of two ints, so it is broadcast."""
    return df.join(F.broadcast(slots(df.sparkSession, regions)), "region")


def write_group(group: TableGroup, tables: dict[str, DataFrame], prefix: str, sort: dict[str, list[str]] | None = None, path: str | None = None) -> dict[str, str]:
    """Writes tables with a region column as one bucket file a region; returns their names in the catalogue, new ones each time.

    Files go to `path`, by default a new folder in the shared one.
    """
    names = {}
    for table, df in tables.items():
        path = path or f"{shared_dir(df.sparkSession)}/group-{group.name}-{uuid.uuid4().hex}"
        names[table] = f"{prefix}_{group.name}_{table}_{uuid.uuid4().hex[:12]}"
        keys = (sort or {}).get(table, [])
        rows = with_slot(df, group.regions).repartition(group.regions, "slot").sortWithinPartitions("slot", *keys)
        rows.write.mode("overwrite").format("parquet").bucketBy(group.regions, "slot").sortBy("slot", *keys).option("path", f"{path}/{table}").saveAsTable(names[table])
    return names


def spans(cuts: list) -> list[tuple]:
    """Runs of an order that end before each cut; None is no bound."""
    return list(zip([None, *cuts], [*cuts, None], strict=True))


def between(rows: DataFrame, by: str, low, high) -> DataFrame:
    """Rows of one of the spans. Those without a value are of the first."""
    if low is not None:
        rows = rows.filter(F.col(by) >= low)
    if high is not None:
        rows = rows.filter(F.col(by) < high) if low is not None else rows.filter((F.col(by) < high) | F.col(by).isNull())
    return rows


class Kept:
    """Rows with a slot as bucket files that are added to, until they are dropped."""

    def __init__(self, spark: SparkSession, regions: int, sort: list[str], partition_by: list[str] | None = None):
        self.spark, self.regions, self.sort, self.partition_by = spark, regions, sort, partition_by
        self.name = f"cp_kept_{uuid.uuid4().hex[:12]}"
        self.path = f"{shared_dir(spark)}/{self.name}"

    def add(self, df: DataFrame) -> Kept:
        """Rows that lie by slot already don't move: Spark leaves out an exchange that changes nothing."""
        out = df.repartition(self.regions, "slot").write.mode("append").format("parquet").bucketBy(self.regions, "slot").sortBy("slot", *self.sort)
        out = out.partitionBy(*self.partition_by) if self.partition_by else out
        out.option("compression", "zstd").option("path", self.path).saveAsTable(self.name)
        return self

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
        path, fs = _path(self.spark, self.path)
        fs.delete(path, True)


def slot_of(spark: SparkSession, regions: int, *wanted: int) -> list[int]:
    found = slots(spark, regions).filter(F.col("region").isin(list(wanted))).collect()  # as many rows as are asked for
    return [r["slot"] for r in sorted(found, key=lambda r: r["region"])]


def read_region(spark: SparkSession, group: TableGroup, name: str, *regions: int) -> DataFrame:
    """Slices of a table; the filter on slot prunes the other bucket files."""
    return spark.table(name).filter(F.col("slot").isin(slot_of(spark, group.regions, *regions)))


# Versions. A version is a directory; a pointer file is moved into place after it is whole.


def _path(spark: SparkSession, path: str):
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark._jsc.hadoopConfiguration())


def versions(spark: SparkSession, base: str) -> list[int]:
    """Committed versions: those with a pointer file."""
    p, fs = _path(spark, f"{base}/_versions")
    return sorted(int(s.getPath().getName()) for s in fs.listStatus(p)) if fs.exists(p) else []


def commit(df: DataFrame, base: str, compact: bool = False, codec: str = "zstd", sort: list[str] | None = None, regions: list[int] | None = None) -> int:
    """Writes df as the next version and moves the pointer; returns its number.

    With `regions` only those slices are taken from df; the others are copied from the version before. copart.store leaves
    such files where they are. A writer that dies before the pointer is moved leaves the old version current.
    """
    spark = df.sparkSession
    done = versions(spark, base)
    number = (done[-1] + 1) if done else 1
    if regions is not None and done:
        df = as_of(spark, base).filter(~F.col("region").isin(regions)).unionByName(df.filter(F.col("region").isin(regions)))
    if compact:
        df = df.repartition("region").sortWithinPartitions("region", *(sort or []))
    df.write.mode("overwrite").option("compression", codec).partitionBy("region").parquet(f"{base}/v{number}")
    mark, fs = _path(spark, f"{base}/_versions/{number}")
    draft, _ = _path(spark, f"{base}/_draft/{number}")
    fs.mkdirs(draft.getParent())
    fs.mkdirs(mark.getParent())
    fs.create(draft, True).close()
    if not fs.rename(draft, mark):
        raise RuntimeError(f"version {number} of {base} was committed by another writer")
    return number


def as_of(spark: SparkSession, base: str, version: int | None = None) -> DataFrame:
    """The current version, or an earlier one."""
    done = versions(spark, base)
    number = done[-1] if version is None else version
    if number not in done:
        raise ValueError(f"no version {number} of {base}")
    return spark.read.parquet(f"{base}/v{number}")


# Long lists. A row holds one bounded chunk, so a popular item never becomes one giant cell.


def _running(rows: DataFrame, key: list[str], order: str, n: str, step: int = 4096) -> DataFrame:
    """rows with `__begin`, the sum of n over those of their key that come before. Sums of runs of `step` order values are
    summed first, so one window has as many rows as a key has runs, and another those of a run."""
    rows = rows.withColumn("__run", F.floor(F.col(order) / step).cast("long"))
    runs = rows.groupBy(*key, "__run").agg(F.sum(n).alias("__n"))
    before = F.coalesce(F.sum("__n").over(Window.partitionBy(*key).orderBy("__run").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    runs = runs.select(*key, "__run", before.alias("__before"))
    inside = F.coalesce(F.sum(n).over(Window.partitionBy(*key, "__run").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumn("__inside", inside).join(runs, [*key, "__run"])
    return rows.withColumn("__begin", F.col("__before") + F.col("__inside")).drop("__run", "__before", "__inside")


def numbered(rows: DataFrame, key: list[str], order: str, step: int, name: str) -> DataFrame:
    """rows with their number (from 0) in their key by an order of whole numbers, all different in a key.

    Counts of runs of `step` order values are summed up first: no task sorts a popular key's rows, and without a key no
    task sees more than a row for 4,096 runs.
    """
    rows = rows.withColumn("__run", F.floor(F.col(order) / step).cast("long"))
    runs = rows.groupBy(*key, "__run").agg(F.count(F.lit(1)).alias("__n"))
    runs = _running(runs.withColumnRenamed("__run", "__at"), key, "__at", "__n").select(*key, F.col("__at").alias("__run"), "__begin")
    inside = F.row_number().over(Window.partitionBy(*key, "__run").orderBy(order)) - 1
    return rows.withColumn("__inside", inside).join(runs, [*key, "__run"]).withColumn(name, F.col("__begin") + F.col("__inside")).drop("__run", "__inside", "__begin")


def runs(rows: DataFrame, key: list[str], order: str, step: int = 1 << 16) -> DataFrame:
    """(key, __run, members): the order values of a key, in order, a row for each run of `step` values that has any. Values
    meet inside map tasks as small distances from the middle of their run, so the exchange moves lists and not rows; equal
    values of a key stay."""
    middle = F.col("__run") * step + step // 2
    found = rows.select(*key, F.floor(F.col(order) / step).cast("long").alias("__run"), F.col(order).alias("__value"))
    found = found.select(*key, "__run", (F.col("__value") - middle).cast("short" if step <= 1 << 16 else "long").alias("__value"))
    found = found.groupBy(*key, "__run").agg(F.sort_array(F.collect_list("__value")).alias("__values"))
    return found.select(*key, "__run", F.transform("__values", lambda x: middle + x).alias("members"))


def chunked_runs(lists: DataFrame, key: list[str], chunk: int = 64, batches: list[Column] | None = None) -> DataFrame:
    """Chunks of the rows of `runs`. Only numbers of members leave their place, and what a run has of a chunk that goes on
    in another run. With batches, arrays of members, there are chunks (key, batch, chunk_no, members) of each of them.

    Left joins and not inner ones: Spark pushes what it infers from an inner join below the exchange of `runs`, and then
    that exchange isn't shared.
    """
    parts = batches or [F.col("members")]
    sizes = lists.select(*key, "__run", *(F.size(p).cast("long").alias(f"__n{k}") for k, p in enumerate(parts)))
    places = [F.struct(*_places(f"__n{k}", key, "__run")).alias(f"__place{k}") for k in range(len(parts))]
    rows = lists.join(sizes.select(*key, "__run", *places), [*key, "__run"], "left")
    one = [F.struct(F.lit(k).alias("batch"), p.alias("members"), f"__place{k}.*") for k, p in enumerate(parts)]
    rows = rows.select(*key, F.inline(F.array(*one)))
    return _cut(rows, [*key, "batch"], chunk) if batches else _cut(rows.drop("batch"), key, chunk)


def _places(n: str, key: list[str], order: str) -> tuple[Column, Column]:
    """(__begin, __total): the sum of n over the rows of a key before this one, and over all of them."""
    window = Window.partitionBy(*key)
    before = F.sum(n).over(window.orderBy(order).rowsBetween(Window.unboundedPreceding, -1))
    return F.coalesce(before, F.lit(0)).alias("__begin"), F.sum(n).over(window).alias("__total")


def _cut(lists: DataFrame, key: list[str], chunk: int) -> DataFrame:
    """(key, chunk_no, members) of rows (key, __begin, __total, members) whose first member has place __begin in a list of
    __total: rows are cut where chunks end, and parts of the same chunk are put together."""
    begin, end = F.col("__begin"), F.col("__begin") + F.size("members")

    def piece(j: Column) -> Column:
        low, high = F.greatest(j * chunk, begin), F.least((j + 1) * chunk, end)
        return F.struct(j.cast("int").alias("chunk_no"), low.alias("__at"), F.slice("members", (low - begin + 1).cast("int"), (high - low).cast("int")).alias("members"))

    def pieces(rows: DataFrame) -> DataFrame:
        parts = F.transform(F.sequence(F.floor(begin / chunk), F.floor((end - 1) / chunk)), piece)
        return rows.select(*key, "__total", F.explode(parts).alias("__piece")).select(*key, "__total", "__piece.*")

    full = F.size("members") == F.least(F.lit(chunk), F.col("__total") - F.col("chunk_no").cast("long") * chunk)
    rows = lists.filter(F.size("members") > 0)
    alone = pieces(rows).filter(full).select(*key, "chunk_no", "members")
    parted = rows.filter((begin % chunk != 0) | ((end % chunk != 0) & (end < F.col("__total"))))
    parted = pieces(parted).filter(~full).groupBy(*key, "chunk_no").agg(F.sort_array(F.collect_list(F.struct("__at", "members"))).alias("__pieces"))
    return alone.unionByName(parted.select(*key, "chunk_no", F.flatten("__pieces.members").alias("members")))


def chunked(rows: DataFrame, key: list[str], order: str, member: str, chunk: int = 64, step: int = 4096) -> DataFrame:
    """(key, chunk_no, members): members of a key in order, `chunk` to a row. step: see numbered, and runs, which serves
    lists of the order values themselves."""
    if order == member:
        return chunked_runs(runs(rows, key, order, step), key, chunk)
    at = numbered(rows, key, order, step, "__at").withColumn("chunk_no", F.floor(F.col("__at") / chunk).cast("int"))
    inside = F.sort_array(F.collect_list(F.struct("__at", member)))
    return at.groupBy(*key, "chunk_no").agg(F.transform(inside, lambda x: x[member]).alias("members"))


def flatten(chunks: DataFrame, key: list[str]) -> DataFrame:
    """(key, at, member): the lists of chunks as rows, at their places in the whole list."""
    begins = _running(chunks.select(*key, "chunk_no", F.size("members").alias("__size")), key, "chunk_no", "__size").select(*key, "chunk_no", "__begin")
    rows = chunks.join(begins, [*key, "chunk_no"]).select(*key, "__begin", F.posexplode("members").alias("__at", "member"))
    return rows.select(*key, (F.col("__begin") + F.col("__at")).alias("at"), "member")


def compact(chunks: DataFrame, key: list[str], chunk: int = 64, step: int = 1 << 18) -> DataFrame:
    """Short chunks, as appends leave them, taken together; order and members stay. Chunks move once, to slices of `step`
    chunk numbers of their key; sums of slices give their places."""
    slices = [*key, "__slice"]
    rows = chunks.filter(F.size("members") > 0).select(*key, F.floor(F.col("chunk_no") / step).cast("int").alias("__slice"), "chunk_no", "members").repartition(*slices)
    inside, inner = _places("__n", slices, "chunk_no")
    rows = rows.withColumn("__n", F.size("members").cast("long")).select("*", inside.alias("__inside"), inner.alias("__sum"))
    sums = rows.filter(F.col("__inside") == 0).select(*slices, "__sum")
    places = sums.select(*slices, *_places("__sum", key, "__slice"))
    rows = rows.select(*slices, "members", "__inside").join(places, slices, "left")  # see chunked_runs
    return _cut(rows.withColumn("__begin", F.col("__begin") + F.col("__inside")), key, chunk)


def pointers(chunks: DataFrame, key: list[str]) -> DataFrame:
    """(key, first_chunk, last_chunk, n_chunks, n_members): where an object's record finds its list."""
    return chunks.groupBy(*key).agg(F.min("chunk_no").alias("first_chunk"), F.max("chunk_no").alias("last_chunk"), F.count(F.lit(1)).cast("int").alias("n_chunks"), F.sum(F.size("members")).alias("n_members"))


def compact_with_pointers(chunks: DataFrame, info: DataFrame, key: list[str], chunk: int = 64) -> tuple[DataFrame, DataFrame]:
    """Compacted chunks, and info (key, pointers, more columns) with pointers to them. Both are of the key's region."""
    dense = compact(chunks, key, chunk)
    fresh = pointers(dense, key)
    return dense, info.drop(*[c for c in fresh.columns if c not in key]).join(fresh, key, "left")


def gap_chunks(chunks: DataFrame, key: list[str]) -> DataFrame:
    """(key, chunk_no, gaps) of chunks of ascending ids: the first gap of a chunk is from the last id of the chunk before.
    The window runs over one number a chunk."""
    last = chunks.select(*key, "chunk_no", F.element_at("members", -1).alias("__last"))
    last = last.select(*key, "chunk_no", F.coalesce(F.lag("__last").over(Window.partitionBy(*key).orderBy("chunk_no")), F.lit(0)).alias("__base"))
    gaps = F.transform("members", lambda x, i: x - F.when(i == 0, F.col("__base")).otherwise(F.element_at("members", i)))
    return chunks.join(last, [*key, "chunk_no"]).select(*key, "chunk_no", gaps.alias("gaps"))


def delta_encode(sorted_ids: Column | str) -> Column:
    """The first id and then the gaps."""
    a = F.col(sorted_ids) if isinstance(sorted_ids, str) else sorted_ids
    return F.transform(a, lambda x, i: F.when(i == 0, x).otherwise(x - F.element_at(a, i)))


def delta_decode(gaps: Column | str) -> Column:
    a = F.col(gaps) if isinstance(gaps, str) else gaps
    start = F.array().cast("array<bigint>")
    return F.aggregate(a, start, lambda acc, x: F.concat(acc, F.array(x + F.coalesce(F.try_element_at(acc, F.lit(-1)), F.lit(0)))))


def varbyte_size(gaps: Column | str) -> Column:
    """Bytes of the gaps in seven-bit groups."""
    a = F.col(gaps) if isinstance(gaps, str) else gaps
    return F.aggregate(a, F.lit(0), lambda n, x: n + F.greatest(F.lit(1), F.ceil(F.log2(x + F.lit(1)) / 7).cast("int")))


def resplit(registry: DataFrame, group: TableGroup, factor: int = 2) -> tuple[DataFrame, DataFrame]:
    """(registry, map of old to new oid) of a range-sliced group with `factor` times the regions.

    Ranges split in place: new region // factor = old region. Ids are given anew in the order of first use.
    """
    if group.how != "range":
        raise ValueError("only range slices split in place")
    target = F.shiftright(F.col("key_hash") * F.lit(group.regions * factor).cast("long"), group.hash_bits).cast("int")
    rows = registry.withColumn("__new", target)
    local = F.row_number().over(Window.partitionBy("__new").orderBy("first_seq", "key_text"))
    rows = rows.withColumn("__oid", oids.pack(F.col("__new"), local))
    fresh = rows.select(F.col("__new").alias("region"), "key_hash", "key_text", F.col("__oid").alias("oid"), "first_seq")
    return fresh, rows.select("oid", F.col("__oid").alias("new_oid"))
