"""Secret scans: fixed patterns, and a likelihood ratio of two character Markov models for what they miss.

Both models have order two over the characters of a candidate run. One is trained on random strings (a seeded
generator over common alphabets, and strings that the patterns mark in a labelled sample), the other on ordinary
words and identifiers of the same sample. A run is a secret if its mean log-likelihood ratio reaches the middle
between low random strings and the median ordinary run of the sample, and SURE at least; so a secret that the sample
holds unmarked doesn't raise the threshold.

Null and empty texts have no spans. Texts are scanned whole; spans are code points, end exclusive. Repeated rows are
scanned each. Columns of the input other than the id and the text aren't read; any text is allowed.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import bounded_sample, pieces, ship_package, table

#: Rows of the labelled sample (smallest hashes of their ids), generated strings, and the shortest run that is judged.
SAMPLE_ROWS, GENERATED, RUN = 2000, 4000, 20
#: Mean log-likelihood ratio, and different characters, that a secret has at least.
SURE, VARIED = 1.0, 8
#: The base patterns with their least lengths.
ASSIGN = re.compile(rb"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
KINDS = ("assign", "access", "hex", "random")
WORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")
_HEX = np.zeros(256, bool)
_HEX[[*b"0123456789abcdef"]] = True
_CHARS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
_CODE = np.full(256, -1, np.int64)
_CODE[[*_CHARS]] = np.arange(len(_CHARS))
_N = len(_CHARS)


def runs(mask: np.ndarray, offsets: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Begin and end of maximal runs inside rows of at least `least` bytes."""
    if not len(mask):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first, last = mask.copy(), mask.copy()
    cuts = offsets[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < len(mask))]
    first[1:] &= ~mask[:-1]
    first[cuts] = mask[cuts]
    last[:-1] &= ~mask[1:]
    last[cuts - 1] = mask[cuts - 1]
    begin, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    long = end - begin >= least
    return begin[long], end[long]


def base_spans(data: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int, int, int]]:
    """(row, kind, begin, end) in bytes of the whole buffer."""
    raw = data.tobytes()
    low = raw.lower()
    begin, end = runs(_HEX[data], offsets, 24)
    rows = np.searchsorted(offsets, begin, "right") - 1
    out = [(r, 2, b, e) for r, b, e in zip(rows.tolist(), begin.tolist(), end.tolist(), strict=True)]
    for words, kind in ((WORDS, 0), ((b"AKIA",), 1)):
        hit: set[int] = set()
        for w in words:
            text = low if kind == 0 else raw
            i = text.find(w)
            while i >= 0:
                r = int(np.searchsorted(offsets, i, "right")) - 1
                hit.add(r)
                i = text.find(w, int(offsets[r + 1]))  # on to the next row; -1 bytes back aren't needed
        for r in sorted(hit):
            a = int(offsets[r])
            for m in (ASSIGN if kind == 0 else ACCESS).finditer(raw[a : offsets[r + 1]]):
                if len(m[2]) >= 6 if kind == 0 else len(m[0]) >= 20:
                    out.append((r, kind, a + m.start(), a + m.end()))
    return out


@dataclass
class Markov:
    ratio: np.ndarray  # log-likelihood ratio of a third character after two
    least: float

    def score(self, data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mean_ratio(self.ratio, data, begin, end)


def _triples(data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    n = end - begin - 2
    at = np.append(0, np.cumsum(n))
    where = np.repeat(begin - at[:-1], n) + np.arange(at[-1])
    return (_CODE[data[where]] * _N + _CODE[data[where + 1]]) * _N + _CODE[data[where + 2]], at


def mean_ratio(ratio: np.ndarray, data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    if not len(begin):
        return np.zeros(0)
    codes, at = _triples(data, begin, end)
    return np.add.reduceat(ratio[codes], at[:-1]) / np.diff(at)


def _log_model(counts: np.ndarray) -> np.ndarray:
    """Order two, smoothed by order one and that by uniform characters."""
    two = counts.reshape(_N, _N, _N).astype(float)
    one = two.sum(0)
    low = (one + 1.0 / _N) / (one.sum(1, keepdims=True) + 1.0)
    return np.log((two + 2.0 * low[None]) / (two.sum(2, keepdims=True) + 2.0)).ravel()


def train(texts: pa.Array, seed: int = 7) -> Markov:
    """Models from a labelled sample: what the base patterns mark is random, other runs are ordinary."""
    draw = np.random.default_rng(seed)
    alphabets = [b"0123456789abcdef", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", _CHARS[:62], _CHARS[:64]]
    made = [bytes(draw.choice(list(alphabets[k % 4]), draw.integers(20, 65)).astype(np.uint8)) for k in range(GENERATED)]
    random, plain = np.zeros(_N**3), np.zeros(_N**3)

    def add(to: np.ndarray, strings: list[bytes]) -> None:
        if strings := [s for s in strings if len(s) > 2]:
            ends = np.cumsum([len(s) for s in strings])
            codes, _ = _triples(np.frombuffer(b"".join(strings), np.uint8), np.append(0, ends[:-1]), ends)
            to += np.bincount(codes, minlength=_N**3)

    add(random, made)
    long_plain: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for _, _, data, offsets in pieces(texts):
        marked = np.zeros(len(data) + 1, bool)
        for _, _, b, e in base_spans(data, offsets):
            marked[b:e] = True
        begin, end = runs(_CODE[data] >= 0, offsets, 3)
        free = ~np.logical_or.reduceat(marked, np.stack([begin, end], 1).ravel())[::2] if len(begin) else np.zeros(0, bool)
        codes, _ = _triples(data, begin[free], end[free]) if free.any() else (np.zeros(0, np.int64), None)
        plain += np.bincount(codes, minlength=_N**3)
        raw = data.tobytes()
        add(random, [raw[b:e] for b, e in zip(begin[~free].tolist(), end[~free].tolist(), strict=True) if e - b >= RUN])
        wide = free & (end - begin >= RUN)
        long_plain.append((data, begin[wide], end[wide]))
    ratio = _log_model(random) - _log_model(plain)
    ends = np.cumsum([len(s) for s in made])
    good = mean_ratio(ratio, np.frombuffer(b"".join(made), np.uint8), np.append(0, ends[:-1]), ends)
    bad = np.concatenate([np.zeros(1), *(mean_ratio(ratio, *x) for x in long_plain)])
    return Markov(ratio, max(SURE, (float(np.quantile(good, 0.02)) + float(np.median(bad))) / 2))


def train_on(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rows: int = SAMPLE_ROWS) -> Markov:
    return train(bounded_sample(docs, id_col, [text_col], rows)[text_col].combine_chunks())


def find(texts: pa.Array, model: Markov) -> list[list[tuple[int, int, int]]]:
    """(begin, kind, end) of each text's spans in code points, sorted."""
    out: list[list[tuple[int, int, int]]] = []
    for at, to, data, offsets in pieces(texts):
        spans = base_spans(data, offsets)
        free = _CODE[data] >= 0
        for _, _, b, e in spans:
            free[b:e] = False  # the parts of a run beside base spans are scored by themselves
        begin, end = runs(free, offsets, RUN)
        hit = model.score(data, begin, end) >= model.least
        for b, e in zip(begin[hit].tolist(), end[hit].tolist(), strict=True):
            if len(np.unique(data[b:e])) >= VARIED:
                spans.append((int(np.searchsorted(offsets, b, "right")) - 1, 3, b, e))
        own: list[list[tuple[int, int, int]]] = [[] for _ in range(to - at)]
        if spans:
            chars = np.append(0, np.cumsum((data & 0xC0) != 0x80))
            for r, kind, b, e in spans:
                zero = chars[offsets[r]]
                own[r].append((int(chars[b] - zero), kind, int(chars[e] - zero)))
        out += [sorted(x) for x in own]
    return out


def scan(docs: DataFrame, model: Markov | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, spans array<struct<kind, begin, end>>): every secret of every text."""
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast(model or train_on(docs, id_col, text_col))
    kind = pa.struct([("kind", pa.string()), ("begin", pa.int32()), ("end", pa.int32())])

    def work(batches):
        for b in batches:
            spans = [[{"kind": KINDS[k], "begin": s, "end": e} for s, k, e in x] for x in find(b.column(1), shared.value)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(spans, pa.list_(kind))], names=["doc_id", "spans"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(work, "doc_id long, spans array<struct<kind: string, begin: int, end: int>>")


def redact(docs: DataFrame, model: Markov | None = None, text_col: str = "text", mask: str = "[SECRET]") -> DataFrame:
    """docs with each span of the text replaced by a mark; overlapping spans are replaced together."""
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast(model or train_on(docs, docs.columns[0], text_col))
    place = docs.columns.index(text_col)

    def work(batches):
        for b in batches:
            texts = b.column(place).to_pylist()
            for r, spans in enumerate(find(b.column(place), shared.value)):
                if spans:
                    parts, at = [], 0
                    for s, _, e in spans:
                        if s >= at:
                            parts += [texts[r][at:s], mask]
                        at = max(at, e)
                    texts[r] = "".join([*parts, texts[r][at:]])
            yield b.set_column(place, b.schema.field(place), pa.array(texts, b.schema.field(place).type))

    return docs.mapInArrow(work, docs.schema)


def op4_secret_scan(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    ship_package(spark)
    shared = spark.sparkContext.broadcast(train_on(docs))

    def digest(batches):
        for b in batches:
            rows = []
            for spans in find(b.column(1), shared.value):
                told = [(k, f"{KINDS[k]}:{s}:{e}") for s, k, e in spans]
                base = ",".join(x for k, x in told if k < 3)
                rows.append((*(sum(k == n for k, _ in told) for n in range(3)), hashlib.sha256(base.encode()).hexdigest(), ",".join(x for _, x in told)))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
            kinds = [pa.int64()] * 3 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True))], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(digest, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
