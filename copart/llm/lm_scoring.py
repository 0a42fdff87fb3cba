"""Language-model scores: a causal self-attention model in numpy over subword ids, beside a word unigram base.

The model gives log10 P(text) = sum of log10 P(class of the next id | window) + log10 P(id | its class, the id before).
One head attends from each id to the ids before it in its own block of 16 and in the block before, so windows overlap by
a block and every id is scored once, in batches with causal and document masks. What it sees is added to how often each
class follows the id (`lean`). Attention weights start from a few training rows (TRAIN_ROWS); then each partition goes once
over all of its training rows, and the partitions' weights are averaged, an id's by how often each saw it. Pairs of
neighbouring ids, and the base's words, are counted over all training rows, and the classes come from those pairs. Inside
a class, pairs are discounted and the rest of the mass goes to the class's ids by their counts, so a class's
probabilities sum to one.

Texts are encoded once: their ids are staged beside them, and counting, the pass and scoring read them.

Words are known by 64-bit hashes. Words that occur often enough to fit FREQUENT entries, and pairs that fit PAIRS, are
broadcast; the others' counts meet their documents in a join.

Null text counts as empty: one end token. Rows with a null id are training rows. Repeated rows count and are scored each.
Columns other than those named aren't read. If there is no training row, N and V are 0 and classes are uniform.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from numpy.lib.stride_tricks import as_strided
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import CHUNK_BYTES, bounded_sample, pieces, ship_package, staged, table, words_of
from copart.llm.quality import fold_of
from copart.llm.tokens import encoder

BLOCK, WIDTH, CLASSES, WIDE = 16, 16, 128, 64
TRAIN_ROWS, STEPS, BATCH = 1200, 1000, 384
#: Blocks of a step, and its length, in the pass over all training rows.
PASS_BATCH, PASS_RATE = 768, 0.004
FREQUENT, PAIRS = 1 << 18, 1 << 20
DISCOUNT, PRIOR = 0.75, 4.0
#: Pairs that a task counts before it passes their counts on (16 bytes each).
HELD_PAIRS = 1 << 21
END_WORD = -7046029254386353131  # the end's place among word hashes
_NEVER = np.float32(-1e9)
_MOST = np.float32(30)  # of a score; keeps exponentials within 32 bits


class Frequent:
    """The log10 probabilities of frequent words or pairs by their hashes. These are spread evenly, so their upper bits lead next to their place."""

    def __init__(self, keys: np.ndarray, logs: np.ndarray):
        keys = keys.view(np.uint64)
        order = np.argsort(keys)
        self.keys, self.logs = np.append(keys[order], np.uint64((1 << 64) - 1)), np.append(logs[order], logs.dtype.type(0))
        bits = max(1, len(keys).bit_length())
        self.shift = np.uint64(64 - bits)
        self.begin = np.searchsorted(self.keys[:-1], np.arange(1 << bits, dtype=np.uint64) << self.shift).astype(np.int32)

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Whether each one is frequent, and its log10 probability or 0."""
        at = self.begin[(hashes >> self.shift).view(np.int64)]
        left = np.flatnonzero(self.keys[at] < hashes)
        while len(left):
            at[left] += 1
            left = left[self.keys[at[left]] < hashes[left]]
        hit = (self.keys[at] == hashes) & (at < len(self.keys) - 1)
        return hit, np.where(hit, self.logs[at], self.logs[-1])


@dataclass
class Pairs:
    """P(class | id before) and P(id | class, id before)."""

    row: np.ndarray  # the row of each id in lean and rest; ids that nothing follows share row 0
    lean: np.ndarray  # (rows, CLASSES) natural logs of the classes' probabilities
    rest: np.ndarray  # (rows, CLASSES) log10 of the mass that a class leaves to ids without an entry
    group: np.ndarray  # class of each id
    inside: np.ndarray  # log10 P(id | class)
    kept: Frequent  # log10 P(id | class, id before) of the pairs kept

    def within(self, before: np.ndarray, ids: np.ndarray) -> np.ndarray:
        return self.find(before, ids)[0]

    def find(self, before: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """log10 P(id | class, id before) from the kept pairs or the class's rest, and whether it is from the pairs."""
        known, logs = self.kept.find(_pair_hash(before * len(self.row) + ids))
        return np.where(known, logs, self.rest.ravel()[self.row[before] * CLASSES + self.group[ids]] + self.inside[ids]), known


def _pair_hash(key: np.ndarray) -> np.ndarray:
    """Another number for each pair, spread evenly."""
    key = key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (key ^ key >> np.uint64(32)) * np.uint64(0xC4CEB9FE1A85EC53)


@dataclass
class Model:
    query_skip: np.ndarray  # (ids, 2 * WIDTH)
    key_value: np.ndarray
    near: np.ndarray  # (16, 32) scores by distance, causal mask included
    out: np.ndarray
    lean: np.ndarray  # the pairs' lean and the bias
    pairs: Pairs


def blocks_of(ids: np.ndarray, offsets: np.ndarray, end: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Inputs and targets (-1: none) of each document in rows of BLOCK, whether a row is a document's first, and the
    first row of each document. A document's inputs are the end id and its ids, its targets the ids and the end id."""
    n = np.diff(offsets) + 1
    rows = -(-n // BLOCK)
    first = np.append(0, np.cumsum(rows))
    inputs = np.full(first[-1] * BLOCK, end, np.int32)
    targets = np.full(first[-1] * BLOCK, -1, np.int32)
    at = np.repeat(first[:-1] * BLOCK - offsets[:-1], n - 1) + np.arange(len(ids))
    inputs[at + 1] = ids
    targets[at] = ids
    targets[first[:-1] * BLOCK + n - 1] = end
    opens = np.zeros(first[-1], bool)
    opens[first[:-1]] = True
    return inputs.reshape(-1, BLOCK), targets.reshape(-1, BLOCK), opens, first


def _windows(t: np.ndarray) -> np.ndarray:
    """Each row of BLOCK (but the first) of t, (rows, BLOCK, width), behind the row before it."""
    return as_strided(t, (len(t) - 1, 2 * BLOCK, t.shape[2]), t.strides, writeable=False)


def _attend(m: Model, x: np.ndarray, opens: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Log-probability of each target class after each id of x[1:] (rows of BLOCK); x[0] is the row before them."""
    own = x[1:]
    qs, kv = np.take(m.query_skip, own, axis=0), _windows(np.take(m.key_value, x, axis=0))
    s = qs[..., :WIDTH] @ kv[..., :WIDTH].transpose(0, 2, 1)
    np.clip(s, -_MOST, _MOST, out=s)
    s += m.near
    s[opens, :, :BLOCK] = _NEVER
    np.exp(s, out=s)
    seen = s @ kv[..., WIDTH:]
    seen /= (s @ np.ones(2 * BLOCK, np.float32))[:, :, None]
    seen += qs[..., WIDTH:]
    np.tanh(seen, out=seen)
    logits = seen.reshape(-1, WIDTH) @ m.out
    logits += np.take(m.lean, m.pairs.row[own.ravel()], axis=0)
    told = logits.ravel()[np.arange(0, logits.size, CLASSES) + target]
    np.exp(logits, out=logits)
    return told - np.log(logits @ np.ones(CLASSES, np.float32))


def score_ids(m: Model, ids: np.ndarray, offsets: np.ndarray, end: int, run: int = 128) -> np.ndarray:
    """log10 P of each document."""
    return score_and_missing(m, ids, offsets, end, run)[0]


def score_and_missing(m: Model, ids: np.ndarray, offsets: np.ndarray, end: int, run: int = 128) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """log10 P of each document by the pairs held, and the pairs not held: document, key, how often."""
    x, y, opens, first = blocks_of(ids, offsets, end)
    x = np.concatenate([x[:1], x])
    flat, real = y.ravel(), y.ravel() >= 0
    inner = np.zeros(len(flat))
    before, after = x[1:].ravel()[real].astype(np.int64), flat[real].astype(np.int64)
    inner[real], known = m.pairs.find(before, after)
    size = len(m.pairs.row)
    doc = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets) + 1)
    missing, often = np.unique((doc[~known] * size + before[~known]) * size + after[~known], return_counts=True)
    group = m.pairs.group[np.maximum(flat, 0)]
    got = np.zeros(len(y))
    for a in range(0, len(y), run):
        at = slice(a * BLOCK, (a + run) * BLOCK)
        told = _attend(m, x[a : a + run + 1], opens[a : a + run], group[at]) / np.log(10) + inner[at]
        got[a : a + run] = np.where(real[at], told, 0).reshape(-1, BLOCK).sum(1)
    return np.add.reduceat(got, first[:-1]) if len(first) > 1 else np.zeros(0), missing // size**2, missing % size**2, often


def group_ids(ids: np.ndarray, size: int, seed: int = 2) -> np.ndarray:
    """classes_of ids in a row."""
    wide = WIDE
    near = np.zeros((size, 2 * wide), np.float32)
    slot = (np.arange(size, dtype=np.uint32) * np.uint32(0x9E3779B1)) >> np.uint32(26)
    for side, (of, by) in enumerate(((ids[1:], ids[:-1]), (ids[:-1], ids[1:]))):
        near[:, side * wide : (side + 1) * wide] = np.bincount(of.astype(np.int64) * wide + slot[by], minlength=size * wide).reshape(size, wide)
    return classes_of(near)


def classes_of(near: np.ndarray) -> np.ndarray:
    """Classes of ids by what stands before and after them (k-means on hashed neighbours); unseen ids share the last."""
    size = len(near)
    count = near.sum(1)
    group = np.full(size, CLASSES - 1, np.int64)
    seen = np.flatnonzero(count)
    if len(seen) < CLASSES:
        group[seen] = np.arange(len(seen))
        return group
    x = np.sqrt(near[seen] / count[seen, None])
    weight = count[seen]
    mean = x[np.argsort(-weight, kind="stable")[: CLASSES - 1]]
    for _ in range(12):
        own = (x @ mean.T - (mean**2).sum(1) / 2).argmax(1)
        for c in range(CLASSES - 1):
            if (own == c).any():
                mean[c] = np.average(x[own == c], axis=0, weights=weight[own == c])
    group[seen] = own
    return group


_MASK = np.where(np.arange(2 * BLOCK)[None] <= np.arange(BLOCK)[:, None] + BLOCK, 0, _NEVER).astype(np.float32)
_SCALE = np.float32(WIDTH**-0.5)


def _gradient(w: dict[str, np.ndarray], pairs: Pairs, x: np.ndarray, y: np.ndarray, opens: np.ndarray, pick: np.ndarray, run: int = 96) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]:
    """Gradients of all but e on the picked blocks, the distinct ids that they hold, and the gradients of these in e. Blocks
    are worked on in runs that fit a processor's cache. Weights stay unnormalised: sums divide what is narrower."""
    kv, qs = np.concatenate([w["k"], w["v"]], 1), np.concatenate([w["q"] * _SCALE, w["s"]], 1)
    ob = np.concatenate([w["o"], w["b"][None]])
    bounded = np.abs(w["o"]).sum(0).max() + w["b"].max() < 2 * _MOST  # lean is below nought
    near, parts, ids, des = w["near"] + _MASK, [], [], []
    scale = np.float32(1 / max(1, int((y[pick] >= 0).sum())))
    for at in range(0, len(pick), run):
        some = pick[at : at + run]
        n = len(some)
        both = np.concatenate([x[np.maximum(some - 1, 0)], x[some]], 1)
        e = np.take(w["e"], both, axis=0)
        own = np.ascontiguousarray(e[:, BLOCK:])
        kv_of, qs_of = (e.reshape(-1, WIDTH) @ kv).reshape(n, 2 * BLOCK, 2 * WIDTH), (own.reshape(-1, WIDTH) @ qs).reshape(n, BLOCK, 2 * WIDTH)
        q, k, v = qs_of[..., :WIDTH], kv_of[..., :WIDTH], kv_of[..., WIDTH:]
        a = q @ k.transpose(0, 2, 1)
        np.clip(a, -_MOST, _MOST, out=a)
        a += near
        a[opens[some], :, :BLOCK] = _NEVER
        np.exp(a, out=a)
        less = 1 / (a @ np.ones(2 * BLOCK, np.float32))[:, :, None]
        mean = a @ v
        mean *= less
        g = np.ones((n, BLOCK, WIDTH + 1), np.float32)
        flat = np.tanh(mean + qs_of[..., WIDTH:], out=g[..., :WIDTH]).reshape(-1, WIDTH)
        g = g.reshape(-1, WIDTH + 1)
        target = y[some].ravel()
        p = g @ ob
        p += np.take(pairs.lean, pairs.row[x[some].ravel()], axis=0)
        if not bounded:
            np.minimum(p, 2 * _MOST, out=p)
        np.exp(p, out=p)
        total = p @ np.ones(CLASSES, np.float32)
        p.ravel()[np.arange(0, p.size, CLASSES) + pairs.group[np.maximum(target, 0)]] -= total
        p *= (np.where(target >= 0, scale, np.float32(0)) / total)[:, None]
        h = (p @ w["o"].T) * (1 - flat**2)
        h = h.reshape(n, BLOCK, WIDTH)
        part = h * less
        ds = part @ v.transpose(0, 2, 1)
        ds -= np.einsum("nij,nij->ni", part, mean)[:, :, None]
        ds *= a
        back = np.empty((n, 2 * BLOCK, 2 * WIDTH), np.float32)
        np.matmul(ds.transpose(0, 2, 1), q, out=back[..., :WIDTH])
        np.matmul(a.transpose(0, 2, 1), part, out=back[..., WIDTH:])
        front = np.empty((n, BLOCK, 2 * WIDTH), np.float32)
        np.matmul(ds, k, out=front[..., :WIDTH])
        front[..., WIDTH:] = h
        de = (back.reshape(-1, 2 * WIDTH) @ kv.T).reshape(n, 2 * BLOCK, WIDTH)
        de[:, BLOCK:] += (front.reshape(-1, 2 * WIDTH) @ qs.T).reshape(n, BLOCK, WIDTH)
        parts.append((e.reshape(-1, WIDTH).T @ back.reshape(-1, 2 * WIDTH), own.reshape(-1, WIDTH).T @ front.reshape(-1, 2 * WIDTH), ds.sum(0), g.T @ p))
        ids.append(both.ravel())
        des.append(de.reshape(-1, WIDTH))
    dkv, dqs, dnear, dob = (sum(x) for x in zip(*parts, strict=True))
    ids = np.concatenate(ids)
    order = np.argsort(ids.astype(np.uint16) if len(w["e"]) <= 1 << 16 else ids, kind="stable")
    begin = np.flatnonzero(np.append(True, np.diff(ids[order]) != 0))
    grad = {"q": dqs[:, :WIDTH] * _SCALE, "k": dkv[:, :WIDTH], "v": dkv[:, WIDTH:], "s": dqs[:, WIDTH:], "near": dnear, "o": dob[:WIDTH], "b": dob[WIDTH]}
    return grad, ids[order][begin], np.add.reduceat(np.concatenate(des)[order], begin, axis=0)


def train(ids: np.ndarray, offsets: np.ndarray, pairs: Pairs, end: int, steps: int = STEPS, seed: int = 1) -> Model:
    return model_of(weights(ids, offsets, pairs, end, steps, seed), pairs)


def weights(ids: np.ndarray, offsets: np.ndarray, pairs: Pairs, end: int, steps: int = STEPS, seed: int = 1) -> dict[str, np.ndarray]:
    """Gradient steps with Adam on random blocks of the sample; backward pass by hand."""
    draw = np.random.default_rng(seed)
    size = len(pairs.group)
    x, y, opens, _ = blocks_of(ids, offsets, end)
    w = {k: draw.normal(0, 0.3, s).astype(np.float32) for k, s in (("e", (size, WIDTH)), ("q", (WIDTH, WIDTH)), ("k", (WIDTH, WIDTH)), ("v", (WIDTH, WIDTH)), ("s", (WIDTH, WIDTH)))}
    w |= {"near": np.zeros((BLOCK, 2 * BLOCK), np.float32), "o": draw.normal(0, 0.3, (WIDTH, CLASSES)).astype(np.float32), "b": np.zeros(CLASSES, np.float32)}
    first, second = {k: np.zeros_like(v) for k, v in w.items()}, {k: np.zeros_like(v) for k, v in w.items()}
    for step in range(1, steps + 1 if len(x) else 1):
        grad, at, de = _gradient(w, pairs, x, y, opens, draw.integers(0, len(x), min(BATCH, len(x))))
        grad["e"] = np.zeros_like(w["e"])
        grad["e"][at] = de
        for n, d in grad.items():
            first[n] += 0.1 * (d - first[n])
            second[n] += 0.02 * (d * d - second[n])
            w[n] -= np.float32(0.02 * (1 - step / (steps + 1))) * (first[n] / (1 - 0.9**step)) / (np.sqrt(second[n] / (1 - 0.98**step)) + 1e-8)
    return w


class Pass:
    """Adam steps once over blocks as they come; an id's own state moves only when it occurs."""

    def __init__(self, w: dict[str, np.ndarray], pairs: Pairs):
        self.w, self.pairs, self.step, self.n = {k: v.copy() for k, v in w.items()}, pairs, 0, 0
        self.first, self.second = {k: np.zeros_like(v) for k, v in w.items()}, {k: np.zeros_like(v) for k, v in w.items()}
        self.often = np.zeros(len(w["e"]), np.int64)
        self.draw = np.random.default_rng(1)

    def see(self, ids: np.ndarray, offsets: np.ndarray, end: int) -> None:
        x, y, opens, _ = blocks_of(ids, offsets, end)
        order = self.draw.permutation(len(x))
        self.often += np.bincount(x[y >= 0], minlength=len(self.often))
        self.n += int((y >= 0).sum())
        for a in range(0, len(x), PASS_BATCH):
            grad, at, grad_e = _gradient(self.w, self.pairs, x, y, opens, order[a : a + PASS_BATCH])
            grad["e"] = grad_e
            self.step += 1
            for n, d in grad.items():
                some = at if n == "e" else slice(None)
                self.first[n][some] += 0.1 * (d - self.first[n][some])
                self.second[n][some] += 0.02 * (d * d - self.second[n][some])
                move = (self.first[n][some] / (1 - 0.9**self.step)) / (np.sqrt(self.second[n][some] / (1 - 0.98**self.step)) + 1e-8)
                self.w[n][some] -= np.float32(PASS_RATE) * move

    def rows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Weights in rows of WIDTH: place, weight in the average, values. After the ids' rows stand those of the others."""
        at = np.flatnonzero(self.often)
        dense = np.concatenate([self.w[k].ravel() for k in _DENSE]).reshape(-1, WIDTH)
        size = len(self.often)
        return np.append(at, size + np.arange(len(dense))), np.append(self.often[at], np.full(len(dense), self.n)), np.concatenate([self.w["e"][at], dense])


_DENSE = ("q", "k", "v", "s", "near", "o", "b")


def with_rows(w: dict[str, np.ndarray], at: np.ndarray, values: np.ndarray) -> dict[str, np.ndarray]:
    """w with these rows (see Pass.rows) in place of its own."""
    size = len(w["e"])
    all_rows = np.concatenate([w["e"], np.concatenate([w[k].ravel() for k in _DENSE]).reshape(-1, WIDTH)])
    all_rows[at] = values
    out, rest = {"e": all_rows[:size]}, all_rows[size:].ravel()
    for k in _DENSE:
        out[k], rest = rest[: w[k].size].reshape(w[k].shape), rest[w[k].size :]
    return out


def model_of(w: dict[str, np.ndarray], pairs: Pairs) -> Model:
    near = np.clip(w["near"], -_MOST, _MOST) + _MASK
    out, bias = np.clip(w["o"], -4, 4), np.clip(w["b"], -10, 10)  # their exponentials stay within 32 bits, too
    return Model(w["e"] @ np.concatenate([w["q"] * _SCALE, w["s"]], 1), w["e"] @ np.concatenate([w["k"], w["v"]], 1), near, out, pairs.lean + bias, pairs)


def _code(batches: Iterator[pa.RecordBatch], path: str | None) -> Iterator[pa.RecordBatch]:
    """The rows with the subword ids of their texts, in as few bytes as hold them."""
    enc = encoder(path)
    for b in batches:
        raw, ends = [np.zeros(0, np.uint8)], [np.zeros(1, np.int64)]
        for _, _, ids, offsets in enc.column(b.column(2)):
            ids = ids.astype(_kind(enc.size))
            raw.append(ids.view(np.uint8))
            ends.append(ends[-1][-1] + offsets[1:] * ids.itemsize)
        ends, raw = np.concatenate(ends), np.concatenate(raw)
        if ends[-1] < 1 << 31:
            coded = pa.Array.from_buffers(pa.binary(), len(b), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(raw)])
            yield pa.RecordBatch.from_arrays([*b.columns, coded], names=["doc_id", "held_out", "text", "ids"])
        else:
            for i in range(len(b)):
                yield pa.RecordBatch.from_arrays([*b.slice(i, 1).columns, pa.array([raw[ends[i] : ends[i + 1]].tobytes()])], names=["doc_id", "held_out", "text", "ids"])


def _kind(end: int) -> type:
    return np.uint16 if end < 1 << 16 else np.uint32


def _coded(column: pa.Array, end: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, row offsets) of runs of rows that _code made."""
    for _, _, raw, offsets in pieces(column.cast(pa.binary()), CHUNK_BYTES * 2):
        ids = raw.view(_kind(end))
        yield ids, offsets // ids.itemsize


def _pass(batches: Iterator[pa.RecordBatch], w: dict[str, np.ndarray], pairs: Pairs) -> Iterator[pa.RecordBatch]:
    """(at, n, v0 to v15): a partition's weights times their part in the average."""
    run, end = Pass(w, pairs), len(pairs.group) - 1
    for b in batches:
        for ids, offsets in _coded(b.column(0), end):
            run.see(ids, offsets, end)
    if run.n:
        at, n, values = run.rows()
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(n.astype(float)), *(pa.array(values[:, j] * n.astype(float)) for j in range(WIDTH))], names=["at", "n", *_VALUES])


_VALUES = [f"v{j}" for j in range(WIDTH)]


def _averaged(rows: DataFrame, w: dict[str, np.ndarray], pairs: Pairs, path: str | None) -> dict[str, np.ndarray]:
    """Weights after a pass over all rows (ids). To the driver comes a row for each id."""
    shared = rows.sparkSession.sparkContext.broadcast((w, pairs))
    got = rows.mapInArrow(lambda it: _pass(it, *shared.value), "at long, n double, " + ", ".join(f"{v} double" for v in _VALUES))
    got = got.groupBy("at").agg(F.sum("n").alias("n"), *(F.sum(v).alias(v) for v in _VALUES)).toArrow()
    n = got["n"].to_numpy()
    return with_rows(w, got["at"].to_numpy(), np.stack([got[v].to_numpy() / n for v in _VALUES], 1).astype(np.float32))


def pairs_of(group: np.ndarray, by_id: np.ndarray, sums: tuple[np.ndarray, ...], kept: tuple[np.ndarray, ...]) -> Pairs:
    """sums: id before, class, count of all pairs, discounted count of the kept ones; kept: id before, id, count."""
    size = len(group)
    mass = np.bincount(group, weights=by_id + 0.5, minlength=CLASSES)
    inside = np.log10((by_id + 0.5) / mass[group])
    before, of, n, taken = sums
    used = np.unique(before)
    row = np.zeros(size, np.int64)
    row[used] = np.arange(1, len(used) + 1)
    count, left = np.zeros((len(used) + 1, CLASSES)), np.ones((len(used) + 1, CLASSES))
    count[row[before], of] = n
    left[row[before], of] = 1 - taken / n
    prior = mass / mass.sum()
    lean = np.log((count + PRIOR * prior) / (count.sum(1, keepdims=True) + PRIOR) + 1e-12)
    first, ids, n = kept
    at = (row[first], group[ids])
    logs = np.log10((n - DISCOUNT) / count[at] + left[at] * 10 ** inside[ids])
    key = first * size + ids
    return Pairs(row, lean.astype(np.float32), np.log10(left).astype(np.float32), group, inside, Frequent(_pair_hash(key), logs.astype(np.float32)))


def _count(batches: Iterator[pa.RecordBatch], end: int) -> Iterator[pa.RecordBatch]:
    """(kind, key, count) of training rows' words (0) and pairs of neighbouring subword ids (1)."""
    size = end + 1

    def told(kind: int, keys: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), kind, np.int32)), pa.array(keys.astype(np.int64)), pa.array(n.astype(np.int64))], names=["kind", "key", "n"])

    def merged() -> pa.RecordBatch:
        keys, at = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
        return told(1, keys, np.bincount(at, weights=np.concatenate([n for _, n in held])))

    held: list[tuple[np.ndarray, np.ndarray]] = []
    for b in batches:
        hashes = [words_of(data, offsets)[0] for _, _, data, offsets in pieces(b.column(0))]
        keys, n = np.unique(np.concatenate(hashes), return_counts=True) if hashes else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        yield told(0, np.append(keys.view(np.int64), END_WORD), np.append(n, len(b)))
        for ids, offsets in _coded(b.column(1), end):
            x, y, _, _ = blocks_of(ids, offsets, end)
            real = y >= 0
            held.append(np.unique(x[real].astype(np.int64) * size + y[real], return_counts=True))
            if sum(len(k) for k, _ in held) > HELD_PAIRS:
                yield merged()
                held.clear()
    if held:
        yield merged()


def _score(batches: Iterator[pa.RecordBatch], model: Model, words: Frequent, with_pairs: bool) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    row = TaskContext.get().partitionId() << 33
    end = len(model.pairs.group) - 1
    for b in batches:
        n_tokens, known, base, rest, often = [], [], [], [], []
        for at, to, data, offsets in pieces(b.column(2)):
            hashes, first, _, _ = words_of(data, offsets)
            hit, logs = words.find(hashes)
            hashes, logs = hashes.view(np.int64), np.append(0.0, np.cumsum(logs))
            hits = np.append(0, np.cumsum(hit))
            n_tokens.append(np.diff(first) + 1)
            base.append(logs[first[1:]] - logs[first[:-1]])
            known.append(hits[first[1:]] - hits[first[:-1]])
            for r in range(to - at):
                left = hashes[first[r] : first[r + 1]][~hit[first[r] : first[r + 1]]]
                keys, n = np.unique(left, return_counts=True)
                rest.append(keys)
                often.append(n.astype(np.int32))
        scores, keys, times, ends = [], [], [], [np.zeros(1, np.int64)]
        for ids, offsets in _coded(b.column(3), end):
            got, doc, key, n = score_and_missing(model, ids, offsets, end)
            if not with_pairs:
                doc, key, n = doc[:0], key[:0], n[:0]
            scores.append(got)
            keys.append(key)
            times.append(n)
            ends.append(ends[-1][-1] + np.searchsorted(doc, np.arange(1, len(got) + 1)))
        join = lambda x, kind: np.concatenate(x).astype(kind) if x else np.zeros(0, kind)
        lists = lambda x, ends, kind: pa.ListArray.from_arrays(pa.array(np.concatenate(ends).astype(np.int32)), pa.array(join(x, kind)))
        yield pa.RecordBatch.from_arrays([
            pa.array(np.arange(row, row + len(b))), b.column(0), b.column(1), pa.array(join(n_tokens, np.int64)), pa.array(join(known, np.int64)), pa.array(join(base, float)),
            pa.array(join(scores, float)), pa.array(rest, pa.list_(pa.int64())), pa.array(often, pa.list_(pa.int32())),
            lists(keys, ends, np.int64), lists(times, ends, np.int32),
        ], names=["row", "doc_id", "held_out", "n_tokens", "n_known", "base_score", "score", "rest", "often", "pairs", "times"])
        row += len(b)


def _often(counts: DataFrame, room: int):
    """The step of a count (powers of sqrt(2)), and the step from which on at most `room` rows stand."""
    step = F.floor(2 * F.log2("n")).cast("int")
    cut_at = 1 << 30
    for k, n in sorted(counts.groupBy(step.alias("k")).count().collect(), reverse=True):
        if n > room:
            break
        room, cut_at = room - n, k
    return step, cut_at


def _classes(counts: DataFrame, size: int) -> np.ndarray:
    """classes_of ids from all counted pairs (key, n). To the driver come at most 2 * WIDE numbers for each id."""
    slot = lambda x: F.shiftright(F.pmod(x * F.lit(0x9E3779B1), F.lit(1 << 32)), 26)
    before, after = F.expr(f"key div {size}"), F.col("key") % size
    sides = F.array(after * (2 * WIDE) + slot(before), before * (2 * WIDE) + WIDE + slot(after))
    got = counts.select(F.explode(sides.cast("array<int>")).alias("at"), "n").groupBy("at").agg(F.sum("n").alias("n")).toArrow()
    near = np.zeros(size * 2 * WIDE, np.float32)
    near[got["at"].to_numpy()] = got["n"].to_numpy()
    return classes_of(near.reshape(size, -1))


def _pairs(spark, counts: DataFrame, group: np.ndarray) -> tuple[Pairs, DataFrame | None]:
    """From counted pairs (key, n), and what the pairs beyond PAIRS (key, more) add to the log10 of their class's rest.
    To the driver come a row for each id, for each id and class, and PAIRS at most."""
    size = len(group)
    step, cut_at = _often(counts, PAIRS)
    each = counts.select("key", F.expr(f"key div {size}").alias("before"), (F.col("key") % size).alias("id"), "n", (step >= cut_at).alias("kept"))
    by_id = each.groupBy("id").agg(F.sum("n").alias("n")).toArrow()
    total = np.zeros(size)
    total[by_id["id"].to_numpy()] = by_id["n"].to_numpy()
    classes = spark.createDataFrame(pa.table({"id": np.arange(size), "of": group}))
    grouped = each.join(F.broadcast(classes), "id").groupBy("before", "of").agg(F.sum("n").alias("all"), F.sum(F.col("n") - DISCOUNT).alias("taken"))
    sums = grouped.toArrow()
    kept = each.filter("kept").select("before", "id", "n").toArrow()
    pairs = pairs_of(group, total, tuple(sums[c].to_numpy() for c in ("before", "of", "all", "taken")), tuple(kept[c].to_numpy() for c in ("before", "id", "n")))
    rare = each.filter("not kept")
    if rare.isEmpty():
        return pairs, None
    inside = spark.createDataFrame(pa.table({"id": np.arange(size), "of": group, "inside": 10**pairs.inside}))
    rare = rare.join(F.broadcast(inside), "id").join(grouped, ["before", "of"])
    more = F.log10(1 + (F.col("n") - DISCOUNT) / ((F.col("all") - F.col("taken")) * F.col("inside")))
    return pairs, rare.select("key", more.alias("more"))


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row."""
    spark = docs.sparkSession
    ship_package(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), (F.coalesce(fold_of(id_col), F.lit(-1)) == 1).alias("held_out"), F.col(text_col).alias("text"))
    train_rows = rows.filter("not held_out")
    enc = encoder(path)
    size = enc.size + 1
    coded = staged(rows.mapInArrow(lambda it: _code(it, path), "doc_id long, held_out boolean, text string, ids binary"))
    learned = coded.filter("not held_out")
    counts = staged(learned.select("text", "ids").mapInArrow(lambda it: _count(it, size - 1), "kind int, key long, n long").groupBy("kind", "key").agg(F.sum("n").alias("n")).filter("n > 0"))

    sample = bounded_sample(train_rows, "doc_id", ["text"], TRAIN_ROWS)["text"].combine_chunks()
    got = [(ids, np.diff(o)) for _, _, ids, o in enc.column(sample)]
    ids = np.concatenate([x for x, _ in got]) if got else np.zeros(0, np.uint32)
    offsets = np.append(0, np.cumsum(np.concatenate([n for _, n in got]))) if got else np.zeros(1, np.int64)
    counted = counts.filter("kind = 1").select("key", "n")
    pairs, rare_pairs = _pairs(spark, counted, _classes(counted, size))
    model = model_of(_averaged(learned.select("ids"), weights(ids, offsets, pairs, enc.size), pairs, path), pairs)

    words = counts.filter("kind = 0").select(F.col("key").alias("word"), "n")
    tokens, distinct = words.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    below = tokens + 0.5 * (distinct + 1)
    step, cut_at = _often(words, FREQUENT)
    few = words.filter(step >= cut_at).toArrow()
    frequent = Frequent(few["word"].to_numpy(), np.log10((few["n"].to_numpy() + 0.5) / max(below, 0.5)))
    shared = spark.sparkContext.broadcast((model, frequent))
    schema = "row long, doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, rest array<long>, often array<int>, pairs array<long>, times array<int>"
    with_pairs = rare_pairs is not None
    scored = staged(coded.mapInArrow(lambda it: _score(it, *shared.value, with_pairs), schema))

    rare = words.filter(step < cut_at)
    left = scored.select("row", F.explode(F.arrays_zip("rest", "often")).alias("w")).select("row", F.col("w.rest").alias("word"), F.col("w.often").alias("k"))
    more = left.join(rare, "word", "left").groupBy("row").agg(
        F.sum(F.col("k") * F.log10((F.coalesce("n", F.lit(0)) + 0.5) / F.lit(float(max(below, 0.5))))).alias("__base"), F.sum(F.when(F.col("n").isNotNull(), F.col("k")).otherwise(0)).alias("__known")
    )
    ends = float(words.filter(F.col("word") == END_WORD).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])
    end_log = float(np.log10((ends + 0.5) / max(below, 0.5)))
    out = scored.drop("rest", "often", "pairs", "times").join(more, "row", "left")
    if rare_pairs is not None:
        met = scored.select("row", F.explode(F.arrays_zip("pairs", "times")).alias("p")).select("row", F.col("p.pairs").alias("key"), F.col("p.times").alias("k"))
        out = out.join(met.join(rare_pairs, "key").groupBy("row").agg(F.sum(F.col("k") * F.col("more")).alias("__more")), "row", "left")
        out = out.withColumn("score", F.col("score") + F.coalesce("__more", F.lit(0.0)))
    return out.select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("__known", F.lit(0)) + F.lit(int(ends > 0))).cast("long").alias("n_known"),
        F.lit(int(tokens)).cast("long").alias("train_tokens"), (F.col("base_score") + F.coalesce("__base", F.lit(0.0)) + F.lit(end_log)).alias("base_score"), "score",
    )


def op6_lm_scoring(spark, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"))
