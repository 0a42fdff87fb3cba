"""Near-duplicate texts by Jaccard similarity of word n-gram sets: an exact join with signature trees.

Equal sets are one class from the start, known by a 128-bit sum of their members. Classes are the leaves of a tree: in
the order of their sizes, and among sets of about one size by min-hashes, they form blocks of bounded size, whose
leaves have token bitmaps and whose inner nodes have the OR of their leaves' bitmaps and the range of their sizes. A
block's root has a wider map of its own.

A pair of nodes is pruned when no sets of their sizes can overlap enough, each set keeping at most the tokens whose
bits the other node has. The dual traversal has three parts:

1. Each block against itself, down its levels; remaining leaf pairs are verified on their whole sets of 64-bit tokens.
   Some leaves of each group found go on to blocks of such leaves, in another order, as long as groups grow together.
2. Every two blocks of fitting sizes: one side is opened, its sets wait in slices while the others' roots pass by. Groups of links found so far
   are nodes' marks: a set meets only blocks that hold another group, and the smaller of two groups looks for the
   larger, so a large group of near copies isn't compared with itself again.
3. Surviving sets meet the block's leaves; those left on either side meet as whole sets, whose overlaps are counted.
   What is passed on is sets, never pairs.

Nothing but these bounds decides which pairs are compared: the order only makes nodes alike. Work of part 2 is quadratic
in the number of sets of about one size, with a constant of some tenths of a microsecond for a set and a block of up to
512 sets. What a slice, a block and a turn of sets at a block's leaves hold is bounded by tokens, so no task gathers a group.

Null and empty texts, and texts without words, have no shingles and link with nothing. A text of fewer words than a
shingle is one shingle. Rows that share an id are one document; rows with a null id get a null component. Columns other
than those named aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import BROADCAST_IDS, Forest, components, fmix, join_ids, pieces, release, shingles_of, ship_package, small, staged, table, words_of

SHINGLE, LEAST = 5, 0.75
#: Children of a node, tokens and classes of a block at most, full blocks of a group, groups of a slice of sets that wait for
#: roots in one task, and tokens of the sets that meet a block's leaves at once.
FANOUT, BLOCK_TOKENS, BLOCK_SETS, GROUP_BLOCKS, SLICE, MEET_TOKENS = 8, 1 << 16, 512, 16, 16, 1 << 20
#: Bytes of roots that are looked up side by side.
ROOT_BYTES = 1 << 22
#: Ratio of sizes inside a run of blocks, leaves that stand for a group in the next round, bits of a root at least, and
#: bytes of a place in a root's map.
BAND, HEADS, ROOT_BITS, PLACE_BYTES = 1.15, 4, 18, 3
_ORDERS = np.array([0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB], np.uint64)


def _sets(texts: pa.Array, k: int) -> Iterator[np.ndarray]:
    for _, _, data, offsets in pieces(texts, 1 << 19):
        hashes, first, _, _ = words_of(data, offsets)
        yield from shingles_of(hashes, first, k)


def _sign(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        n, one, two, low = [], [], [], []
        for s in _sets(b.column(1), k):
            n.append(len(s))
            one.append(int(s.sum(dtype=np.uint64)) - (1 << 63))
            two.append(int(fmix(s ^ np.uint64(0x5555555555555555)).sum(dtype=np.uint64)) - (1 << 63))
            low.append([(s * m).min() if len(s) else np.uint64(0) for m in _ORDERS])
        low = (fmix(np.array(low, np.uint64).reshape(-1, len(_ORDERS))) >> np.uint64(1)).view(np.int64)
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int32()), pa.array(one, pa.int64()), pa.array(two, pa.int64()), *(pa.array(low[:, j]) for j in range(len(_ORDERS)))], names=["id", "n", "one", "two", "h0", "h1", "h2"])


def similar(a: np.ndarray, b: np.ndarray, least: float) -> bool:
    """Whether two sorted sets reach the similarity."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return False
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    both = int((b[at] == a).sum())
    return 100 * both >= round(100 * least) * (len(a) + len(b) - both)


def needed(n: int, low: np.ndarray, least: float) -> np.ndarray:
    """The overlap that a set of n needs with any set of at least `low`."""
    share = round(100 * least)
    return np.ceil(share * (n + np.maximum(low, np.ceil(least * n - 1e-9))) / (100 + share) - 1e-9)


def leaf_maps(sets: list[np.ndarray]) -> np.ndarray:
    """A bitmap of each set, by the upper bits of its tokens; some four bits a token of the largest."""
    bits = int(max(8, np.ceil(np.log2(4 * max(len(s) for s in sets)))))
    maps = np.zeros((len(sets), 1 << bits), bool)
    for row, s in zip(maps, sets, strict=True):
        row[(s >> np.uint64(64 - bits)).view(np.int64)] = True
    return np.packbits(maps, axis=1)


class Tree:
    """Levels of a signature tree over sets in their order, the leaves first."""

    def __init__(self, sets: list[np.ndarray]):
        size = np.array([len(s) for s in sets], np.int64)
        self.maps = leaf_maps(sets)
        self.seen = self.pruned = 0  # node pairs
        self.levels = [(self.maps.view(np.uint64), size, size, np.bitwise_count(self.maps).sum(1, dtype=np.int64))]
        while len(self.levels[-1][1]) > 1:
            maps, low, high, least = self.levels[-1]
            at = np.arange(0, len(low), FANOUT)
            self.levels.append((np.bitwise_or.reduceat(maps, at), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at), np.minimum.reduceat(least, at)))

    def pairs(self, least: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Leaf pairs i < j that survive, in runs of bounded length."""
        stack = [(len(self.levels) - 1, np.zeros(1, np.int64), np.zeros(1, np.int64))]
        share = least / (1 + least) - 1e-9
        while stack:
            level, a, b = stack.pop()
            maps, low, high, bits = self.levels[level]
            both = np.bitwise_count(maps[a] & maps[b]).sum(1, dtype=np.int64)
            most = np.minimum(high[a] - np.maximum(0, bits[a] - both), high[b] - np.maximum(0, bits[b] - both))
            keep = (most >= share * (low[a] + low[b])) & (high[a] >= least * low[b] - 1e-9) & (high[b] >= least * low[a] - 1e-9)
            self.seen, self.pruned = self.seen + len(keep), self.pruned + int((~keep).sum())
            a, b = a[keep], b[keep]
            if level == 0:
                yield a, b
                continue
            n = len(self.levels[level - 1][1])
            for at in range(0, len(a), 256):
                x, y = a[at : at + 256], b[at : at + 256]
                i = (x[:, None, None] * FANOUT + np.arange(FANOUT)[:, None]) + np.zeros((1, 1, FANOUT), np.int64)
                j = (y[:, None, None] * FANOUT + np.arange(FANOUT)) + np.zeros((1, FANOUT, 1), np.int64)
                i, j = i.ravel(), j.ravel()
                good = (i < n) & (j < n) & ((i < j) if level == 1 else (i <= j))
                stack.append((level - 1, i[good], j[good]))


def linked(sets: list[np.ndarray], tree: Tree, least: float, forest: Forest) -> list[tuple[int, int]]:
    """Links that join one block's groups in the forest."""
    out = []
    for a, b in tree.pairs(least) if len(sets) > 1 else ():
        for i, j in zip(a.tolist(), b.tolist(), strict=True):
            if forest.find(i) != forest.find(j) and similar(sets[i], sets[j], least):
                forest.join(i, j)
                out.append((i, j))
    return out


class Roots:
    """Blocks' roots of one width side by side, so that one look-up of a token asks all of them."""

    def __init__(self, rows: list[dict]):
        self.block, self.low, self.high, self.group, self.most, self.next = (np.array([r[c] for r in rows], np.int64) for c in ("block", "low", "high", "group", "most", "next"))
        size = len(rows[0]["root"])
        self.bits = (8 * size).bit_length() - 1
        self.maps = np.empty((8 * size, len(rows)), np.uint8)
        for k, r in enumerate(rows):
            self.maps[:, k] = np.unpackbits(np.frombuffer(r["root"], np.uint8))

    def wanted(self, n: np.ndarray, p: np.ndarray, own: np.ndarray, group: np.ndarray, members: np.ndarray, least: float) -> np.ndarray:
        """For each set (n tokens, p of them looked up) and block, how many of them the block must have to hold a partner of
        another group; no count is enough for blocks that can't or needn't."""
        n, p, own, group, members = (np.asarray(x)[:, None] for x in (n, p, own, group, members))
        other = np.where(self.group != group, self.most, self.next)
        fits = (other > members) | (other == members) & (self.block > own)
        fits &= (self.block != own) & (self.high >= least * n - 1e-9) & (least * self.low <= n + 1e-9)
        return np.where(fits, p - (n - needed(n, self.low, least)), np.inf)

    def count(self, places: np.ndarray) -> np.ndarray:
        """How many of the looked-up tokens each block has."""
        rows = self.maps[places >> (8 * PLACE_BYTES - self.bits)]
        if len(rows) <= 255:
            return np.add.reduce(rows, axis=0, dtype=np.uint8)
        return sum(np.add.reduce(rows[k : k + 255], axis=0, dtype=np.uint8).astype(np.int64) for k in range(0, len(rows), 255))


def looked_up(s: np.ndarray, least: float) -> np.ndarray:
    """Some of a set's tokens, evenly spaced: so many that a root, a quarter full, seldom has enough of them by chance."""
    n = len(s)
    p = min(n, int(np.ceil((1 - least) / 0.75 * n + 2.5 * np.sqrt(n))))
    return s[np.arange(p) * n // p] if p else s


def _short(s: np.ndarray) -> bytes:
    return np.ascontiguousarray(s).view(np.uint8).reshape(-1, 8)[:, 8 - PLACE_BYTES :].tobytes()


def _places(short: bytes) -> np.ndarray:
    raw = np.zeros((len(short) // PLACE_BYTES, 4), np.uint8)
    raw[:, :PLACE_BYTES] = np.frombuffer(short, np.uint8).reshape(-1, PLACE_BYTES)
    return raw.view("<u4").ravel().astype(np.int64)


def _rows(batches: Iterator[pa.RecordBatch], n: int) -> Iterator[tuple[tuple, Iterator[dict]]]:
    """Runs of rows that agree in their first n columns, in sorted partitions."""

    def each():
        for b in batches:
            for at in range(0, len(b), 1000):
                yield from b.slice(at, 1000).to_pylist()

    keys: list[str] = []

    def key(row: dict) -> tuple:
        if not keys:
            keys.extend(list(row)[:n])
        return tuple(row[k] for k in keys)

    yield from groupby(each(), key)


def _out(rows: list[dict], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist(rows, schema=schema)


_BUILT = pa.schema([
    ("kind", pa.int32()), ("block", pa.int64()), ("rep", pa.int64()), ("other", pa.int64()), ("n", pa.int32()), ("high", pa.int32()), ("h0", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()),
    ("reps", pa.list_(pa.int64())), ("sizes", pa.list_(pa.int32())), ("root", pa.binary()), ("data", pa.binary()),
])
_BUILT_SQL = "kind int, block long, rep long, other long, n int, high int, h0 long, h1 long, h2 long, reps array<long>, sizes array<int>, root binary, data binary"
_LINK, _LOOK, _NODE, _HEAD = range(4)


def _build(batches: Iterator[pa.RecordBatch], least: float, whole: bool) -> Iterator[pa.RecordBatch]:
    """Blocks (block, rep, other, h0, h1, h2, tokens) joined with themselves: links, leaves for the next round of each group
    that brought several together (`other` says which ones were one before) and, if `whole`, the trees and what their
    sets look up."""
    out: list[dict] = []
    for (block,), rows in _rows(batches, 1):
        rows = list(rows)
        sets = [np.frombuffer(r["tokens"], np.uint64) for r in rows]
        tree, forest, first = Tree(sets), Forest(len(sets)), {}
        for i, r in enumerate(rows):
            forest.join(i, first.setdefault(r["other"], i))
        out += [{"kind": _LINK, "rep": rows[i]["rep"], "other": rows[j]["rep"]} for i, j in linked(sets, tree, least, forest)]
        groups: dict[int, list[int]] = {}
        for i in range(len(sets)):
            groups.setdefault(forest.find(i), []).append(i)
        for g in groups.values():
            if len({rows[i]["other"] for i in g}) > 1:
                for i in sorted({g[k * (len(g) - 1) // (HEADS - 1)] for k in range(HEADS)}):
                    out.append({"kind": _HEAD, "rep": rows[i]["rep"], "other": rows[g[0]]["rep"], "n": len(sets[i]), "data": rows[i]["tokens"], **{h: rows[i][h] for h in ("h0", "h1", "h2")}})
        if whole:
            out += [{"kind": _LOOK, "block": block, "rep": r["rep"], "n": len(t), "data": _short(looked_up(t, least))} for r, t in zip(rows, sets, strict=True)]
        if whole:
            sizes = [len(t) for t in sets]
            bits = min(8 * PLACE_BYTES, max(ROOT_BITS, int(np.ceil(np.log2(4 * sum(sizes))))))
            root = np.zeros(1 << bits, bool)
            for t in sets:
                root[(t >> np.uint64(64 - bits)).view(np.int64)] = True
            out.append({"kind": _NODE, "block": block, "n": min(sizes), "high": max(sizes), "reps": [r["rep"] for r in rows], "sizes": sizes, "root": np.packbits(root).tobytes(), "data": tree.maps.tobytes()})
        if len(out) > 2000:
            yield _out(out, _BUILT)
            out = []
    yield _out(out, _BUILT)


def _cut(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.RecordBatch]:
    """(rep, block) of classes (part, band, n, rep) in order: a block ends where a band ends or when it is full."""
    now, block, tokens, held = None, 0, 0, 0
    for b in batches:
        out = []
        for part, band, n in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
            if now is None or part != now[0]:
                block, tokens, held = 0, 0, 0
            elif band != now[1] or tokens + n > most or held == BLOCK_SETS:
                block, tokens, held = block + 1, 0, 0
            now, tokens, held = (part, band), tokens + n, held + 1
            out.append((part << 24) + block)
        yield pa.RecordBatch.from_arrays([b.column(3), pa.array(out, pa.int64())], names=["rep", "block"])


def placed(classes: DataFrame, order: str, banded: bool, most: int = BLOCK_TOKENS) -> DataFrame:
    """(rep, block) of classes (rep, n, h0, h1, h2). Groups of blocks are numbered in order by the tokens before them: the
    driver sums some 256 counts for each band of sizes. A crowded count is several groups, dealt by id."""
    band = F.floor(F.log("n") / float(np.log(BAND))).cast("int") if banded else F.lit(0)
    rows = classes.select("rep", "n", band.alias("band"), F.shiftright(order, 55).cast("int").alias("cell"), F.col(order).alias("h"))
    counts = sorted(tuple(r) for r in rows.groupBy("band", "cell").agg(F.sum("n").alias("t")).collect())
    firsts, parts, at, full = [], [], 0, 0
    for _, _, t in counts:
        if full and full + t > GROUP_BLOCKS * most:
            at, full = at + 1, 0
        many = -(-t // (GROUP_BLOCKS * most))
        firsts.append(at)
        parts.append(many)
        at, full = (at + many, 0) if many > 1 else (at, full + t)
    way = classes.sparkSession.createDataFrame(pa.table({
        "band": pa.array([c[0] for c in counts], pa.int32()), "cell": pa.array([c[1] for c in counts], pa.int32()), "first": pa.array(firsts, pa.int64()), "many": pa.array(parts, pa.int64())
    }))
    rows = rows.join(F.broadcast(way), ["band", "cell"]).withColumn("part", F.col("first") + F.pmod(F.xxhash64("rep"), F.col("many")))
    rows = rows.select("part", "band", "n", "rep", "h").repartition("part").sortWithinPartitions("part", "band", "h", "rep")
    return staged(rows.mapInArrow(lambda it: _cut(it, most), "rep long, block long"))


def with_tokens(source: DataFrame, of: DataFrame, k: int) -> DataFrame:
    """of (rep, ...) with each class's tokens, from the texts of source (id, text); the smallest text of an id that has
    several. Beyond BROADCAST_IDS rows of `of` both sides are shuffled."""
    names = [c for c in of.columns if c != "rep"]
    few = of.groupBy("rep").agg(F.collect_list(F.struct(*names)).alias("to"))
    few = F.broadcast(few) if of.count() <= BROADCAST_IDS else few
    met = source.join(few, F.col("id") == F.col("rep")).select("id", "text", "to")

    def work(batches):
        for b in batches:
            out = [s.tobytes() for s in _sets(b.column(1), k)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(out, pa.binary())], names=["rep", "to", "tokens"])

    kind = dict(few.dtypes)["to"]
    found = met.mapInArrow(work, f"rep long, to {kind}, tokens binary").filter("length(tokens) > 0")
    return found.select("rep", F.explode("to").alias("__to"), "tokens").select("rep", "__to.*", "tokens")


def _look(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    """The sets of a slice, then the roots of the blocks that they may have partners in, which pass by."""
    schema = pa.schema([("block", pa.int64()), ("rep", pa.int64()), ("n", pa.int32()), ("group", pa.int64()), ("data", pa.binary())])

    def met(sets: list[dict], nodes: list[dict]) -> Iterator[pa.RecordBatch]:
        out, roots = [], Roots(nodes)
        for at in range(0, len(sets), 2048):
            some = sets[at : at + 2048]
            n, own, group, most = (np.array([r[c] for r in some], np.int64) for c in ("n", "block", "group", "most"))
            p = np.array([len(r["data"]) // PLACE_BYTES for r in some], np.int64)
            wanted = roots.wanted(n, p, own, group, most, least)
            for i in np.flatnonzero(np.isfinite(wanted).any(1)).tolist():
                r = some[i]
                for k in np.flatnonzero(roots.count(_places(r["data"])) >= wanted[i]).tolist():
                    out.append({"block": nodes[k]["block"], "rep": r["rep"], "n": r["n"], "group": r["group"], "data": r["data"]})
                if len(out) > 1000:
                    yield _out(out, schema)
                    out = []
        yield _out(out, schema)

    for _, rows in _rows(batches, 1):
        sets: list[dict] = []
        nodes: list[dict] = []
        for r in rows:
            if r["kind"] == 0:
                sets.append(r)
                continue
            if nodes and (len(r["root"]) != len(nodes[0]["root"]) or len(nodes) * len(r["root"]) >= ROOT_BYTES):
                yield from met(sets, nodes)
                nodes = []
            nodes.append(r)
        if nodes:
            yield from met(sets, nodes)
    yield _out([], schema)


def _open(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    """A block's leaves, then the sets that look for partners there: the leaves (side 0) and sets (1) that may have some."""
    schema = pa.schema([("block", pa.int64()), ("turn", pa.int64()), ("side", pa.int32()), ("rep", pa.int64()), ("group", pa.int64())])
    for (block, turn), rows in _rows(batches, 2):
        out: list[dict] = []
        hit = np.zeros(0, bool)
        for r in rows:
            if r["kind"] == 0:
                reps, sizes = np.array(r["reps"], np.int64), np.array(r["sizes"], np.int64)
                size = len(r["data"]) // len(reps)
                maps = np.ascontiguousarray(np.unpackbits(np.frombuffer(r["data"], np.uint8).reshape(len(reps), size), axis=1).T)
                bits = (8 * size).bit_length() - 1
                of = {x["rep"]: x["group"] for x in r["groups"] or ()}
                groups, hit = np.array([of.get(x, x) for x in r["reps"]], np.int64), np.zeros(len(reps), bool)
                continue
            n, places = r["n"], _places(r["data"])
            if bits > 8 * PLACE_BYTES:
                found = np.full(len(reps), len(places))  # a place is a run of such a map's bits and prunes nothing
            else:
                found = maps[places >> (8 * PLACE_BYTES - bits)].sum(0, dtype=np.int64)
            good = (found >= len(places) - (n - needed(n, sizes, least))) & (groups != r["group"]) & (sizes >= least * n - 1e-9) & (least * sizes <= n + 1e-9)
            if good.any():
                hit |= good
                out.append({"block": block, "turn": turn, "side": 1, "rep": r["rep"], "group": r["group"]})
        out += [{"block": block, "turn": turn, "side": 0, "rep": a, "group": g} for a, g in zip(reps[hit].tolist(), groups[hit].tolist(), strict=True)] if hit.any() else []
        yield _out(out, schema)
    yield _out([], schema)


def _verify(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    """A block's whole sets, then those that meet them: links between their groups."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
    share = round(100 * least)
    for _, rows in _rows(batches, 2):
        held: list[dict] = []
        tokens = None
        up: dict[int, int] = {}
        out: list[dict] = []

        def find(x: int, up=up) -> int:
            while x in up:
                x = up[x]
            return x

        for r in rows:
            own = np.frombuffer(r["tokens"], np.uint64)
            if r["side"] == 0:
                held.append({"rep": r["rep"], "group": r["group"], "tokens": own})
                continue
            if tokens is None:  # an inverted list of the block's sets
                sizes = np.array([len(h["tokens"]) for h in held], np.int64)
                every = np.concatenate([h["tokens"] for h in held]) if held else np.zeros(0, np.uint64)
                order = np.argsort(every, kind="stable")
                owner = np.repeat(np.arange(len(held)), sizes)[order]
                tokens, begin = np.unique(every[order], return_index=True)
                begin = np.append(begin, len(every))
            at = np.searchsorted(tokens, own)
            at[at == len(tokens)] = 0
            at = at[tokens[at] == own] if len(tokens) else at[:0]
            n = begin[at + 1] - begin[at]
            total = np.append(0, np.cumsum(n))
            both = np.bincount(owner[np.repeat(begin[at] - total[:-1], n) + np.arange(total[-1])], minlength=len(held))
            for i in np.flatnonzero((100 * both >= share * (sizes + len(own) - both)) & (both > 0)).tolist():
                x, y = find(held[i]["group"]), find(r["group"])
                if x != y:
                    up[max(x, y)] = min(x, y)
                    out.append({"a": held[i]["rep"], "b": r["rep"]})
        yield _out(out, schema)
    yield _out([], schema)


def links(source: DataFrame, classes: DataFrame, least: float, k: int, most: int = BLOCK_TOKENS) -> DataFrame:
    """(a, b): links that join all groups of classes (rep, n, h0, h1, h2), whose texts are those of source (id, text)."""
    tail = [c for c in classes.columns if c.startswith("h")]
    place = placed(classes, "h0", True, most)
    sets = with_tokens(source, place.join(classes, "rep").select("rep", "block", *tail).distinct(), k).select("block", "rep", F.col("rep").alias("other"), *tail, "tokens")
    sets = sets.repartition("block").sortWithinPartitions("block", "h0", "rep")
    built = staged(sets.mapInArrow(lambda it: _build(it, least, True), _BUILT_SQL))
    found = built.filter(F.col("kind") == _LINK).select(F.col("rep").alias("a"), F.col("other").alias("b"))

    heads, step = built.filter(F.col("kind") == _HEAD), 1
    while not heads.isEmpty():  # each round has fewer groups
        heads, order = heads.select("rep", "other", "n", *tail, F.col("data").alias("tokens")), f"h{step % len(tail)}"
        met = heads.join(placed(heads, order, False, most).distinct(), "rep").select("block", "rep", "other", *tail, "tokens")
        met = staged(met.repartition("block").sortWithinPartitions("block", order, "rep").mapInArrow(lambda it: _build(it, least, False), _BUILT_SQL))
        found = found.union(met.filter(F.col("kind") == _LINK).select(F.col("rep").alias("a"), F.col("other").alias("b")))
        heads, step = met.filter(F.col("kind") == _HEAD), step + 1

    del sets, heads
    release(source.sparkSession)
    known = components(found)
    members = known.groupBy("component").agg(F.count(F.lit(1)).alias("most"))
    known = small(staged(known.join(members, "component").select(F.col("node").alias("rep"), F.col("component").alias("group"), "most")))
    of_block = place.join(known, "rep", "left").select("block", "rep", F.coalesce("group", "rep").alias("group"), F.coalesce("most", F.lit(1)).alias("most"), F.col("group").isNotNull().alias("known"))
    ranked = of_block.groupBy("block", "group").agg(F.max("most").alias("most")).groupBy("block").agg(F.slice(F.sort_array(F.collect_list(F.struct("most", "group")), False), 1, 2).alias("top"))
    marks = of_block.filter("known").select("block", "rep", "group").distinct().groupBy("block").agg(F.collect_list(F.struct("rep", "group")).alias("groups"))
    cut = F.expr(f"shiftright(block, 24) div {SLICE}")

    nodes = built.filter(F.col("kind") == _NODE)
    roots = nodes.join(small(staged(ranked)), "block").select(
        cut.alias("of"), "block", F.col("n").alias("low"), "high", F.col("top")[0]["group"].alias("group"), F.col("top")[0]["most"].alias("most"), F.coalesce(F.get("top", F.lit(1))["most"], F.lit(0)).alias("next"), "root"
    )
    seeking = built.filter(F.col("kind") == _LOOK).join(known, "rep", "left")
    seeking = seeking.select(cut.alias("slice"), "block", "rep", "n", F.coalesce("group", "rep").alias("group"), F.coalesce("most", F.lit(1)).alias("most"), "data")
    # Which runs of blocks have roots that a slice of sets waits for: a row for each slice on either side.
    past = roots.groupBy("of").agg(F.min("low").alias("low"), F.max("high").alias("high"), F.max("block").alias("last"), F.max("most").alias("largest"))
    waiting = seeking.groupBy("slice").agg(F.min("n").alias("least_n"), F.max("n").alias("most_n"), F.min("block").alias("first"), F.min("most").alias("smallest"))
    fits = (F.col("high") >= least * F.col("least_n") - 1e-9) & (least * F.col("low") <= F.col("most_n") + 1e-9)
    waiting = staged(waiting)
    way = small(staged(past.join(waiting, fits & ((F.col("largest") > F.col("smallest")) | (F.col("last") > F.col("first")))).select("of", "slice", "least_n", "most_n")))
    passing = roots.join(way, "of").filter(fits).drop("of", "least_n", "most_n")  # fits: now by block
    none = lambda kind: F.lit(None).cast(kind)
    left = passing.select("slice", F.lit(1).alias("kind"), "block", none("long").alias("rep"), none("int").alias("n"), "low", "high", "group", "most", "next", "root", none("binary").alias("data"))
    right = seeking.select("slice", F.lit(0).alias("kind"), "block", "rep", "n", none("int").alias("low"), none("int").alias("high"), "group", "most", none("long").alias("next"), none("binary").alias("root"), "data")
    met = left.union(right).repartition("slice").sortWithinPartitions("slice", "kind", "block")
    survivors = staged(met.mapInArrow(lambda it: _look(it, least), "block long, rep long, n int, group long, data binary"))
    if survivors.isEmpty():
        return found

    turns = small(staged(survivors.groupBy("block").agg(F.ceil(F.sum("n") / F.lit(MEET_TOKENS)).alias("turns"))))
    left = nodes.join(turns, "block").join(small(staged(marks)), "block", "left").select("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("turns") - 1)).alias("turn"), F.lit(0).alias("kind"), none("long").alias("rep"), none("int").alias("n"), none("long").alias("group"), "reps", "sizes", "groups", "data")
    right = survivors.join(turns, "block").select("block", F.pmod(F.xxhash64("rep"), F.col("turns")).alias("turn"), F.lit(1).alias("kind"), "rep", "n", "group", none("array<long>").alias("reps"), none("array<int>").alias("sizes"), none("array<struct<rep: long, group: long>>").alias("groups"), "data")
    met = left.union(right).repartition("block", "turn").sortWithinPartitions("block", "turn", "kind")
    near = staged(met.mapInArrow(lambda it: _open(it, least), "block long, turn long, side int, rep long, group long"))
    if near.isEmpty():
        return found
    met = with_tokens(source, near, k).select("block", "turn", "side", "rep", "group", "tokens")
    met = met.repartition("block", "turn").sortWithinPartitions("block", "turn", "side")
    return found.union(met.mapInArrow(lambda it: _verify(it, least), "a long, b long"))


def near_duplicates(docs: DataFrame, least: float = LEAST, k: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text", block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row."""
    ship_package(docs.sparkSession)
    source = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    signed = staged(source.mapInArrow(lambda it: _sign(it, k), "id long, n int, one long, two long, h0 long, h1 long, h2 long"))
    whole = signed.filter("id is not null and n > 0")
    classes = staged(whole.groupBy("one", "two", "n").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("members"), *(F.min(h).alias(h) for h in ("h0", "h1", "h2"))))
    copied = small(staged(classes.filter("members > 1").select("one", "two", "n", "rep")))
    classed = staged(whole.select("id", "one", "two", "n").join(copied, ["one", "two", "n"], "left").select("id", F.coalesce("rep", "id").alias("rep")).distinct())
    # Two different sets are at most n / (n + 1) similar, n being the smaller size.
    found = links(source, staged(classes.filter(F.col("n") >= least * (F.col("n") + 1) - 1e-9).select("rep", "n", "h0", "h1", "h2")), least, k, block_tokens)
    shared = classed.groupBy("id").agg(F.min("rep").alias("__low"), F.max("rep").alias("__high")).filter("__low < __high")
    found = components(found.union(shared.select("__low", "__high")))
    of = classed.join(found, F.col("rep") == F.col("node"), "left").groupBy("id").agg(F.min(F.coalesce("component", "rep")).alias("component_id"))
    rows = signed.select(F.col("id").alias("doc_id"), F.col("n").cast("long").alias("n_shingles"))
    return rows.join(of, F.col("doc_id") == F.col("id"), "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, least: float = LEAST, k: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with the smallest id of each group of near duplicates, every row of that id once."""
    found = near_duplicates(docs, least, k, id_col, text_col)
    gone = staged(found.filter("component_id < doc_id").select("doc_id").distinct())
    return join_ids(docs, id_col, gone, "left_anti")


def op5_ngram_jaccard(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words
  FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 5 THEN [array_to_string(words, ' ')]
    ELSE list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i + 4], ' ')) END) AS g FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
shared AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM shared JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 75 * (x.n + y.n - k)),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a)
SELECT r.a AS doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, r.c AS component_id
FROM (SELECT a, min(b) AS c FROM reach GROUP BY a) r LEFT JOIN n ON n.doc_id = r.a
"""
