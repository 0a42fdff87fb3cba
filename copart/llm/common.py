"""What the operators share: staging in the shared folder, size-checked joins, word hashing, connected components."""

from __future__ import annotations

import gc
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copart.state import shared_dir, ship_package, staged

__all__ = ["shared_dir", "ship_package", "staged"]

#: A set of ids is broadcast up to this many rows (8 bytes each); beyond it the join shuffles.
BROADCAST_IDS = 1_000_000
#: Text is worked on in pieces of about so many bytes; a longer document is one piece.
CHUNK_BYTES = 1 << 20
#: Bytes of text that come to the driver for fitting a model.
SAMPLE_BYTES = 64 << 20

def release(spark: SparkSession) -> None:
    """Asks the driver for a collection, upon which Spark's cleaner removes the shuffle files of frames that are gone."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def table_dir(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/copart-{uuid.uuid4().hex}"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def small(df: DataFrame, bound: int = BROADCAST_IDS) -> DataFrame:
    """The staged df, to be broadcast while a count shows that it has at most `bound` rows; beyond it joins shuffle."""
    return F.broadcast(df) if df.count() <= bound else df


def join_ids(df: DataFrame, key: str, ids: DataFrame, how: str, bound: int = BROADCAST_IDS) -> DataFrame:
    """Rows of df whose key is (how=left_semi) or isn't (left_anti) in the one-column, staged table ids.

    ids goes to every executor only while a count shows that it has at most `bound` rows; beyond that both sides
    are shuffled.
    """
    name = fresh(df, "__id")
    ids = ids.select(F.col(ids.columns[0]).alias(name))
    if ids.count() <= bound:
        ids = F.broadcast(ids)
    return df.join(ids, F.col(key) == F.col(name), how)


def bounded_sample(df: DataFrame, id_col: str, columns: list[str], rows: int, most: int = SAMPLE_BYTES) -> pa.Table:
    """At most `rows` ids' columns, those of the smallest hashes: ids are chosen first, then only their rows are read.

    Of rows that share an id the smallest is taken, by the columns in order. Together the string columns hold at most `most`
    bytes: in the order of hashes, an id whose strings don't fit any more is passed over.
    """
    strings = [c for c, kind in df.select(*columns).dtypes if kind == "string"]
    df = df.select(F.col(id_col).alias("__key"), *columns)
    few = df.select(F.col("__key").alias("__id")).filter("__id is not null").distinct().orderBy(F.xxhash64("__id"), "__id").limit(rows)
    got = df.join(F.broadcast(few), F.col("__key") == F.col("__id")).groupBy("__id").agg(F.min(F.struct(*columns)).alias("s"))
    got = staged(got.select("__id", "s.*"))
    size = sum((F.coalesce(F.octet_length(F.col(c)), F.lit(0)).cast("long") for c in strings), F.lit(0).cast("long"))
    sizes, taken, left = got.select("__id", size.alias("n")).orderBy(F.xxhash64("__id"), "__id").collect(), [], most
    for key, n in sizes:
        if n <= left:
            taken.append(key)
            left -= n
    if len(taken) < len(sizes):
        got = got.filter(F.col("__id").isin(taken))
    return got.toArrow().sort_by("__id")


def fmix(x: np.ndarray) -> np.ndarray:
    """A bijective mixer of 64-bit values."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


_seed = fmix(np.arange(1, 258, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
BYTE_CODES = _seed[:256]
BASE = _seed[256] | np.uint64(1)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and row offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = np.int64 if pa.types.is_large_string(column.type) else np.int32
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], wide)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = column.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]] if len(offsets) else data[:0], offsets - (offsets[0] if len(offsets) else 0)


def pieces(column: pa.Array, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, past the last row, bytes, offsets) of runs of rows with about `most` bytes together."""
    data, offsets = text_buffers(column)
    at, n = 0, len(column)
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1)
        yield at, to, data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def words_of(data: np.ndarray, offsets: np.ndarray, space: np.ndarray = _SPACE, fold: np.ndarray = _LOWER) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words: runs of bytes outside `space` (ASCII white space), after `fold` (A-Z lower-cased).

    Returns a 64-bit hash of each word, the first word of each row (one entry more than rows), and where words
    begin and end.
    """
    rows = len(offsets) - 1
    if not len(data):
        z = np.zeros(0, np.int64)
        return np.zeros(0, np.uint64), np.zeros(rows + 1, np.int64), z, z
    inside = ~space[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    cuts = offsets[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < len(data))]
    first[cuts] = inside[cuts]
    begin = np.flatnonzero(first)
    if not len(begin):
        z = np.zeros(0, np.int64)
        return np.zeros(0, np.uint64), np.zeros(rows + 1, np.int64), z, z
    where = np.flatnonzero(inside)
    at = np.searchsorted(where, begin)
    length = np.diff(np.append(at, len(where)))
    place = np.arange(len(where)) - np.repeat(at, length)
    powers = np.full(int(length.max()), BASE, np.uint64)
    powers[0] = 1
    powers = np.multiply.accumulate(powers)
    code = BYTE_CODES[fold[data[where]]] * powers[place]
    hashes = fmix(np.add.reduceat(code, at) + length.astype(np.uint64))
    return hashes, np.searchsorted(begin, offsets), begin, begin + length


_STEP = _seed[200:205] | np.uint64(1)


def shingles_of(hashes: np.ndarray, first: np.ndarray, k: int = 5) -> Iterator[np.ndarray]:
    """The sorted distinct hashes of each row's k-word shingles; a row of fewer words has its whole sequence as one."""
    n = len(hashes)
    if n >= k:
        mixed = np.zeros(n - k + 1, np.uint64)
        for j in range(k):
            mixed = mixed + hashes[j : n - k + 1 + j] * _STEP[j % 5] * np.uint64(2 * (j // 5) + 1)
        mixed = fmix(mixed)
    for a, b in zip(first[:-1], first[1:], strict=True):
        if b - a >= k:
            yield np.unique(mixed[a : b - k + 1])
        elif b > a:
            odd = np.arange(3, 2 * (b - a) + 3, 2, dtype=np.uint64)
            whole = (hashes[a:b] * odd * _STEP[np.arange(b - a) % 5]).sum(keepdims=True) + np.uint64(b - a)
            yield fmix(whole ^ np.uint64(0x5851F42D4C957F2D))
        else:
            yield np.zeros(0, np.uint64)


class Forest:
    """Union-find over 0..n-1; a root is the smallest of its set."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable, for each node of edges (a, b), both long.

    Alternates two rewritings of the edge table (each node's larger neighbours, then its smaller ones, are hung on
    the smallest neighbour) until it is a set of stars. Every round is staged in the shared folder; only two sums
    per round come to the driver.
    """
    spark = edges.sparkSession
    now = staged(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())

    def mark(df: DataFrame):
        return df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()

    seen = mark(now)
    for _ in range(rounds):
        if not seen[0]:
            break
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.filter("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        hung = large.join(least, "a").filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = staged(hung.union(least.select("a", F.col("m").alias("b"))).distinct())
        was, seen = seen, mark(now)
        if was == seen:
            break
    else:
        raise RuntimeError("the components did not settle")
    ends = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return ends.union(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
