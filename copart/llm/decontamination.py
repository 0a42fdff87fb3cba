"""Benchmark passages in documents, found by q-gram lemma filtering and banded alignment.

Texts are compared as UTF-8 bytes with Latin capitals lower-cased and white space as spaces. If an item of m bytes occurs with
at most k edits, the occurrence shares at least m + 1 - q(k + 1) q-grams with it, on diagonals at most k apart. So
the q-grams that a row shares are counted in diagonal bands that overlap by k; bands that reach the bound are aligned
inside the row and the band, and regions within the edit budget are kept. A band is narrower than its item, so that two
occurrences without overlap never share one. With q = 8 a q-gram is one 64-bit word, so counts are exact.

The budget is RATE of an item's length, less where the bound would not be positive. An item below LEAST bytes is searched
for exactly, between word ends: letters, digits and bytes beyond ASCII that go on at either end of it make another word.
An item of fewer bytes than a q-gram is looked up at the starts of words. An item over SEGMENT bytes is searched for in
equal segments, each with its own budget, so bands stay narrow; whoever holds the item within its budget holds one of
them within its own. A segment found is reported as the item. Null items and those without a letter or digit are no
passages. Null and empty texts hold nothing. Repeated rows are searched each, repeated items reported each. Columns
other than those named aren't read.
"""

from __future__ import annotations

from bisect import bisect_left
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import _LOWER, pieces, ship_package, table

Q, RATE, LEAST, SEGMENT = 8, 0.08, 24, 4096
#: Bytes of benchmark that are indexed at once; a larger benchmark is searched for in so many passes. Places of shared
#: q-grams that are counted at once.
INDEX_BYTES, POSTINGS = 8 << 20, 1 << 21
_FILTER_BITS = 21
_FOLD = _LOWER.copy()
_FOLD[[9, 10, 11, 12, 13]] = 32
_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_ONE = 1 << 32  # an edit, above the start that the low half carries


def fold(data: np.ndarray) -> np.ndarray:
    """Lower case of A-Z and of the two-byte letters À to Þ, and spaces for white space; lengths stay."""
    out = _FOLD[data]
    at = np.flatnonzero(data[:-1] == 0xC3) + 1
    at = at[(data[at] >= 0x80) & (data[at] <= 0x9E) & (data[at] != 0x97)]
    out[at] += 0x20
    return out


def _grams(data: np.ndarray) -> np.ndarray:
    if len(data) < Q:
        return np.zeros(0, np.uint64)
    return np.ndarray(len(data) - Q + 1, "<u8", np.ascontiguousarray(data), strides=(1,)).copy()


def _slot(codes: np.ndarray) -> np.ndarray:
    return (codes * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - _FILTER_BITS)


@dataclass
class Index:
    ids: np.ndarray  # item ids
    texts: list[np.ndarray]  # folded bytes
    size: np.ndarray
    budget: np.ndarray
    bound: np.ndarray  # shared q-grams at least
    width: np.ndarray  # of a band
    codes: np.ndarray  # sorted distinct q-grams
    begin: np.ndarray
    item: np.ndarray
    place: np.ndarray
    filter: np.ndarray
    short: dict[int, tuple[np.ndarray, list[list[int]]]] = field(default_factory=dict)  # by bytes: codes, item ids of each


def _code(text: np.ndarray) -> int:
    return int.from_bytes(text.tobytes(), "little")


def index(ids: list[int], texts: pa.Array, rate: float = RATE) -> Index:
    kept, items = [], []
    short: dict[int, dict[int, list[int]]] = {}
    for at, to, data, offsets in pieces(texts):
        for r in range(to - at):
            text = fold(data[offsets[r] : offsets[r + 1]])
            if not _WORD[text].any():
                continue
            if len(text) < Q:
                short.setdefault(len(text), {}).setdefault(_code(text), []).append(ids[at + r])
            else:
                parts = np.array_split(text, -(-len(text) // SEGMENT))
                kept += [ids[at + r]] * len(parts)
                items += parts
    size = np.array([len(x) for x in items], np.int64)
    budget = np.minimum((size * rate).astype(np.int64), (size + 1 - 1) // Q - 1)
    budget[size < LEAST] = 0
    bound = size + 1 - Q * (budget + 1)
    codes = [_grams(x) for x in items]
    item = np.repeat(np.arange(len(items), dtype=np.int32), [len(c) for c in codes])
    place = np.concatenate([np.arange(len(c), dtype=np.int32) for c in codes]) if codes else np.zeros(0, np.int32)
    codes = np.concatenate(codes) if codes else np.zeros(0, np.uint64)
    order = np.argsort(codes, kind="stable")
    distinct, begin = np.unique(codes[order], return_index=True)
    seen = np.zeros(1 << _FILTER_BITS, bool)
    seen[_slot(distinct)] = True
    width = 1 << np.maximum(4, np.ceil(np.log2(np.maximum(1, budget)))).astype(np.int64)
    return Index(np.array(kept, np.int64), items, size, budget, bound, width, distinct, np.append(begin, len(codes)), item[order], place[order], seen, {n: (np.array(sorted(c), np.uint64), [c[x] for x in sorted(c)]) for n, c in short.items()})


def _candidates(data: np.ndarray, offsets: np.ndarray, ix: Index) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, item, band) whose shared q-grams reach the item's bound."""
    none = (np.zeros(0, np.int64),) * 3
    codes = _grams(data)
    at = np.flatnonzero(ix.filter[_slot(codes)]) if len(codes) and len(ix.codes) else none[0]
    if not len(at):
        return none
    where = np.minimum(np.searchsorted(ix.codes, codes[at]), len(ix.codes) - 1)
    row = np.searchsorted(offsets, at, "right") - 1
    same = (ix.codes[where] == codes[at]) & (at + Q <= offsets[row + 1])  # a q-gram across two rows is none of either
    at, where, row = at[same], where[same], row[same]
    if not len(at):
        return none
    zero = int(ix.place.max()) + 1 + int(ix.width.max())
    bands = (len(data) + zero) // int(ix.width.min()) + 2
    rows = len(offsets) - 1
    n = ix.begin[where + 1] - ix.begin[where]
    total = np.append(0, np.cumsum(n))
    out, open_keys, open_counts, a = [], np.zeros(0, np.int64), np.zeros(0, np.int64), 0
    while a < len(at):  # a run of q-grams; the counts of its last row may go on in the next one
        b = max(a + 1, int(np.searchsorted(total, total[a] + POSTINGS, "right")) - 1)
        key, count = _counted(at[a:b], row[a:b], ix.begin[where[a:b]], n[a:b], zero, rows, bands, ix)
        key, back = np.unique(np.concatenate([open_keys, key]), return_inverse=True)
        count = np.bincount(back, weights=np.concatenate([open_counts, count])).astype(np.int64)
        ended = key // bands % rows < row[b - 1] if b < len(at) else np.ones(len(key), bool)
        out.append(key[ended][count[ended] >= ix.bound[key[ended] // bands // rows]])
        open_keys, open_counts, a = key[~ended], count[~ended], b
    key = np.concatenate(out)
    item = key // bands // rows
    return key // bands % rows, item, key % bands * ix.width[item] - zero


def _counted(at: np.ndarray, row: np.ndarray, begin: np.ndarray, n: np.ndarray, zero: int, rows: int, bands: int, ix: Index) -> tuple[np.ndarray, np.ndarray]:
    """Shared q-grams in each (item, row, band)."""
    total = np.append(0, np.cumsum(n))
    entry = np.repeat(begin - total[:-1], n) + np.arange(total[-1])
    item = ix.item[entry].astype(np.int64)
    diagonal = np.repeat(at, n) - ix.place[entry] + zero
    band = diagonal // ix.width[item]
    low = diagonal - band * ix.width[item] < ix.budget[item]  # also in the band below, which reaches up by the budget
    key = (item * rows + np.repeat(row, n)) * bands + band
    return np.unique(np.concatenate([key, key[low] - 1]), return_counts=True)


def _whole_words(data: np.ndarray, begin: np.ndarray, end: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Whether regions in rows low to high aren't parts of longer words."""
    before = (begin > low) & _WORD[data[np.maximum(begin - 1, 0)]] & _WORD[data[np.minimum(begin, len(data) - 1)]]
    after = (end < high) & _WORD[data[np.minimum(end, len(data) - 1)]] & _WORD[data[np.maximum(end - 1, 0)]]
    return ~before & ~after


def _find_short(data: np.ndarray, offsets: np.ndarray, ix: Index) -> list[tuple[int, int, int, int]]:
    """(row, item id, begin, end) of items of fewer bytes than a q-gram."""
    out = []
    if not ix.short or not len(data):
        return out
    grams = _grams(np.append(data, np.zeros(Q - 1, np.uint8)))
    row = np.searchsorted(offsets, np.arange(len(data)), "right") - 1
    for n, (codes, ids) in ix.short.items():
        code = grams & np.uint64((1 << 8 * n) - 1)
        at = np.minimum(np.searchsorted(codes, code), len(codes) - 1)
        begin = np.flatnonzero((codes[at] == code) & (np.arange(len(data)) + n <= offsets[row + 1]))
        begin = begin[_whole_words(data, begin, begin + n, offsets[row[begin]], offsets[row[begin] + 1])]
        out += [(int(row[b]), i, b, b + n) for b in begin.tolist() for i in ids[at[b]]]
    return out


def _align(data: np.ndarray, low: np.ndarray, high: np.ndarray, item: np.ndarray, diagonal: np.ndarray, ix: Index) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Fewest edits of each candidate inside its band, and where that region begins and ends."""
    k = ix.budget[item]
    wide = ix.width[item] + 3 * k + 1
    span = int(wide.max())
    size = ix.size[item]
    pattern = np.full((len(item), int(size.max())), 256, np.int16)
    for r, i in enumerate(item.tolist()):
        pattern[r, : size[r]] = ix.texts[i]
    base = (diagonal - k)[:, None] + np.arange(span)  # text position before the first byte
    far = np.int64(1 << 30) * _ONE
    own = np.arange(span) < wide[:, None]  # a narrower band's region begins in the band
    cost = np.where(own & (base >= low[:, None]) & (base <= high[:, None]), base - base.min() + 0, far)
    zero = base.min()
    best, begin, end = np.full(len(item), 1 << 30), np.zeros(len(item), np.int64), np.zeros(len(item), np.int64)
    along = np.arange(span, dtype=np.int64) * _ONE
    for step in range(1, pattern.shape[1] + 1):
        now = base + step
        inside = (now > low[:, None]) & (now <= high[:, None])
        byte = np.where(inside, data[np.clip(now - 1, 0, len(data) - 1)], 257)
        new = cost + np.where(byte == pattern[:, step - 1 : step], 0, _ONE)
        new[~inside] = far
        new[:, :-1] = np.minimum(new[:, :-1], cost[:, 1:] + _ONE)
        cost = np.minimum.accumulate(np.minimum(new, far) - along, axis=1) + along
        for r in np.flatnonzero(size == step).tolist():
            j = int(cost[r].argmin())
            best[r], begin[r], end[r] = cost[r, j] >> 32, (cost[r, j] & (_ONE - 1)) + zero, min(now[r, j], high[r])
    return best, begin, end


def find(texts: pa.Array, ix: Index) -> list[tuple[int, int, int, int, int]]:
    """(row, item id, begin, end, edits), in code points; of overlapping regions of an item the best one."""
    out = []
    for at, _, data, offsets in pieces(texts):
        folded = fold(data)
        found = [(r, i, b, e, 0) for r, i, b, e in _find_short(folded, offsets, ix)]
        row, item, diagonal = _candidates(folded, offsets, ix)
        by_size = np.argsort(ix.size[item], kind="stable")
        aligned = []
        for c in range(0, len(item), 256):
            now = by_size[c : c + 256]
            rows, some = row[now], item[now]
            edits, begin, end = _align(folded, offsets[rows], offsets[rows + 1], some, diagonal[now], ix)
            good = edits <= ix.budget[some]
            good &= (ix.size[some] >= LEAST) | _whole_words(folded, begin, end, offsets[rows], offsets[rows + 1])
            aligned += zip(rows[good].tolist(), some[good].tolist(), begin[good].tolist(), end[good].tolist(), edits[good].tolist(), strict=True)
        found += [(r, int(ix.ids[i]), b, e, n) for r, i, b, e, n in best(aligned)]
        if found:
            chars = np.append(0, np.cumsum((data & 0xC0) != 0x80))
            out += [(at + r, i, int(chars[b] - chars[offsets[r]]), int(chars[e] - chars[offsets[r]]), n) for r, i, b, e, n in found]
    return sorted(out)


def best(regions: list[tuple[int, int, int, int, int]]) -> list[tuple[int, int, int, int, int]]:
    """Of overlapping regions (row, item, begin, end, edits) of an item in a row, those of fewest edits, the first ones first."""
    kept: dict[tuple[int, int], list[tuple[int, int, int]]] = {}  # sorted, apart
    for r, i, b, e, n in sorted(set(regions), key=lambda x: (x[0], x[1], x[4], x[2], x[3])):
        own = kept.setdefault((r, i), [])
        at = bisect_left(own, (b, e, n))
        if (at == 0 or own[at - 1][1] <= b) and (at == len(own) or own[at][0] >= e):
            own.insert(at, (b, e, n))
    return [(r, i, *x) for (r, i), own in kept.items() for x in own]


def indexes(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", rate: float = RATE, most: int = INDEX_BYTES) -> list[Index]:
    """One index for each `most` bytes of benchmark, so that what is broadcast stays bounded."""
    items = benchmark.select(F.col(id_col).cast("long").alias("i"), F.col(text_col).alias("t")).filter("t is not null")
    size = items.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    parts = -(-size // most) or 1
    out = []
    for part in range(parts):
        some = items.filter(F.pmod(F.xxhash64("i", "t"), F.lit(parts)) == part) if parts > 1 else items
        some = some.toArrow().sort_by([("i", "ascending"), ("t", "ascending")])
        out.append(index(some["i"].to_pylist(), some["t"].combine_chunks(), rate))
    return out


def regions(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", rate: float = RATE) -> DataFrame:
    """(doc_id, item_id, begin, end, edits): where documents hold benchmark items."""
    spark = docs.sparkSession
    ship_package(spark)
    out = None
    for ix in indexes(benchmark, rate=rate):
        shared = spark.sparkContext.broadcast(ix)

        def work(batches, shared=shared):
            for b in batches:
                rows = find(b.column(1), shared.value)
                ids = b.column(0).take(pa.array([x[0] for x in rows], pa.int64()))
                yield pa.RecordBatch.from_arrays([ids, *(pa.array([x[j] for x in rows], t) for j, t in ((1, pa.int64()), (2, pa.int32()), (3, pa.int32()), (4, pa.int32())))], names=["doc_id", "item_id", "begin", "end", "edits"])

        found = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col)).mapInArrow(work, "doc_id long, item_id long, begin int, end int, edits int")
        out = found if out is None else out.union(found)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", rate: float = RATE) -> DataFrame:
    """docs without those that hold a benchmark item."""
    spark = docs.sparkSession
    ship_package(spark)
    for ix in indexes(benchmark, rate=rate):
        docs = docs.filter(~_holds(spark.sparkContext.broadcast(ix))(F.col(text_col)))
    return docs


def _holds(shared):
    @F.arrow_udf("boolean")
    def holds(texts: pa.Array) -> pa.Array:
        hit = np.zeros(len(texts), bool)
        hit[[x[0] for x in find(texts, shared.value)]] = True
        return pa.array(hit)

    return holds


def op9_decontamination(spark, sf_dir: str) -> DataFrame:
    return regions(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
