"""Best-fit packing of token pieces into sequences of a fixed length, in a tree of residual rounds.

A document is its ids and one end id. One longer than a sequence is cut into full pieces; the first piece may be
shorter. Leaves of the tree are runs of pieces inside one partition: they are packed best-fit, longest first, and
bins that are nearly full are final. Emptier bins go up as single items; FAN_IN partitions (later: nodes) meet at
their parent, which packs them again, until one node is left. All underfull bins go up but those that not even the
emptiest bin of all fits into. A node of more than NODE_ITEMS bins is packed in parts, and the last node again in
other parts as long as its bins become noticeably fewer, so memory is bounded and no bin is settled early.

Null and empty texts are one end id. Repeated rows are packed as often as they come. Columns of the input other
than the id and the text aren't read.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import ship_package, staged, table
from copart.llm.tokens import encoder

SEQUENCE, END_ID = 2048, 0
#: Free places up to which a bin is final, pieces of a leaf, nodes under a parent, bins that are packed at once, and the
#: share of bins by which another round at the last node must have made them fewer.
NEARLY_FULL, LEAF_PIECES, FAN_IN, NODE_ITEMS, FEWER = 8, 50_000, 8, 50_000, 0.02
#: A bin's number holds the partition, the leaf of the partition and the bin inside it; of a node the level, the part, the
#: node and the bin.
_LEVEL, _SHARE, _PART, _LEAF = 56, 41, 27, 17


def best_fit(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """Bin and offset of each item, longest first into the fullest bin that holds it; and the fill of each bin."""
    where, offset, fill = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), []
    free: list[int] = []  # sorted distinct free sizes
    bins: dict[int, list[int]] = {}
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        k = bisect_left(free, n)
        if k < len(free):
            size = free[k]
            b = bins[size].pop()
            if not bins[size]:
                del bins[size], free[k]
        else:
            size, b = capacity, len(fill)
            fill.append(0)
        where[i], offset[i] = b, fill[b]
        fill[b] += n
        if size > n:
            if size - n not in bins:
                bins[size - n] = []
                insort(free, size - n)
            bins[size - n].append(b)
    return where, offset, fill


def cut(total: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of `total` ids."""
    head = total % capacity or capacity
    return [(0, head)] + [(head + k * capacity, capacity) for k in range((total - head) // capacity)]


def _settle(fill: list[int], capacity: int) -> np.ndarray:
    """True for bins that are nearly full."""
    return np.array(fill, np.int64) >= capacity - NEARLY_FULL


def _leaves(batches: Iterator[pa.RecordBatch], capacity: int, path: str | None) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    part, leaf = TaskContext.get().partitionId(), 0
    held: list[tuple] = []

    def flush():
        doc_ids, piece, start, lengths, crc = zip(*held, strict=True)
        lengths = np.array(lengths, np.int64)
        where, offset, fill = best_fit(lengths, capacity)
        final = _settle(fill, capacity)
        number = (part << _PART) + (leaf << _LEAF) + where
        return pa.RecordBatch.from_arrays([
            pa.array(doc_ids, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(lengths), pa.array(crc, pa.int64()),
            pa.array(number), pa.array(offset), pa.array(np.array(fill, np.int64)[where]), pa.array(final[where]),
        ], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "fill", "final"])

    for batch in batches:
        doc_ids = batch.column(0).to_pylist()
        for at, to, ids, offsets in encoder(path).column(batch.column(1)):
            for r in range(at, to):
                own = np.append(ids[offsets[r - at] : offsets[r - at + 1]], np.uint32(END_ID)).astype("<u4")
                held += [(doc_ids[r], k, start, n, zlib.crc32(own[start : start + n])) for k, (start, n) in enumerate(cut(len(own), capacity))]
                if len(held) >= LEAF_PIECES:
                    yield flush()
                    leaf, held = leaf + 1, []
    if held:
        yield flush()


def _node(items: pa.Table, capacity: int, level: int) -> pa.Table:
    items = items.sort_by("sequence_id")
    node, part = items["node"][0].as_py(), items["part"][0].as_py()
    where, offset, fill = best_fit(items["fill"].to_numpy(), capacity)
    final = _settle(fill, capacity)
    number = (level << _LEVEL) + (part << _SHARE) + (node << _LEAF) + where
    return pa.table({
        "node": items["node"], "item": items["sequence_id"], "parent": pa.array(number), "shift": pa.array(offset),
        "fill": pa.array(np.array(fill, np.int64)[where]), "final": pa.array(final[where]),
    })


def _at_level(capacity: int, level: int):
    return lambda items: _node(items, capacity, level)


def pack(docs: DataFrame, capacity: int = SEQUENCE, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, node_items: int = NODE_ITEMS) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset): where each piece lies. No ids are moved."""
    ship_package(docs.sparkSession)
    columns = ["doc_id", "piece", "start", "length", "ids_crc32"]
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long, fill long, final boolean"
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    leaves = staged(source.mapInArrow(lambda it: _leaves(it, capacity, path), schema))

    up = leaves.filter("not final").groupBy("sequence_id").agg(F.first("fill").alias("fill")).withColumn("node", F.expr(f"shiftright(sequence_id, {_PART})"))
    levels: list[DataFrame] = []
    before = None
    while True:
        level = len(levels) + 1
        up = up.withColumn("node", F.expr(f"node div {FAN_IN}"))
        nodes, items, emptiest = up.agg(F.max("node"), F.count(F.lit(1)), F.min("fill")).first()
        if not items or nodes == 0 and before is not None and items > (1 - FEWER) * before:
            break
        parts = up.groupBy("node").agg(F.ceil(F.count(F.lit(1)) / F.lit(node_items)).alias("parts"))
        fits = up.filter(F.col("fill") + emptiest <= capacity).join(parts, "node")  # the others can't take any bin
        fits = fits.withColumn("part", F.pmod(F.xxhash64("sequence_id", F.lit(level)), F.col("parts")))
        packed = staged(fits.groupBy("node", "part").applyInArrow(_at_level(capacity, level), "node long, item long, parent long, shift long, fill long, final boolean"))
        levels.append(packed)
        if nodes == 0 and items <= node_items:
            break
        before = items if nodes == 0 else None
        up = packed.filter("not final").groupBy("node", "parent").agg(F.first("fill").alias("fill")).withColumnRenamed("parent", "sequence_id")
    # Each carried bin's way up: one join of small tables for each level of the tree.
    if not levels:
        return leaves.select(*columns, "sequence_id", "offset")
    way = levels[0].select("item", F.col("parent").alias("at"), "shift")
    for level in levels[1:]:
        step = level.select(F.col("item").alias("at"), F.col("parent").alias("__next"), F.col("shift").alias("__more"))
        way = way.join(step, "at", "left").select("item", F.coalesce("__next", "at").alias("at"), (F.col("shift") + F.coalesce("__more", F.lit(0))).alias("shift"))
    rest = leaves.filter("not final").join(way, F.col("sequence_id") == F.col("item"), "left")
    rest = rest.select(*columns, F.coalesce("at", "sequence_id").alias("sequence_id"), (F.col("offset") + F.coalesce("shift", F.lit(0))).alias("offset"))
    return leaves.filter("final").select(*columns, "sequence_id", "offset").union(rest)


def sequences(docs: DataFrame, placed: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """(sequence_id, ids): the packed sequences. Encodes again and moves each piece's ids once; ids must be distinct."""

    def cut_ids(batches):
        for batch in batches:
            pieces_of, ids_of, number = batch.column(2).to_pylist(), [], []
            for at, to, ids, offsets in encoder(path).column(batch.column(1)):
                for r in range(at, to):
                    own = np.append(ids[offsets[r - at] : offsets[r - at + 1]], np.uint32(END_ID)).astype(np.int32)
                    for p in pieces_of[r]:
                        ids_of.append(own[p["start"] : p["start"] + p["length"]])
                        number.append((p["sequence_id"], p["offset"]))
            if number:
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in number]), pa.array([x[1] for x in number]), pa.array(ids_of, pa.list_(pa.int32()))], names=["sequence_id", "offset", "ids"])

    ship_package(docs.sparkSession)
    of = placed.groupBy(F.col("doc_id").alias("__id")).agg(F.collect_list(F.struct("start", "length", "sequence_id", "offset")).alias("__pieces"))
    texts = docs.select(F.col(id_col).cast("long").alias("__key"), F.col(text_col).alias("__text"))
    rows = texts.join(of, F.col("__key") == F.col("__id")).select("__id", "__text", "__pieces")
    parts = rows.mapInArrow(cut_ids, "sequence_id long, offset long, ids array<int>")
    return parts.groupBy("sequence_id").agg(F.flatten(F.transform(F.sort_array(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])).alias("ids"))


def op1_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
