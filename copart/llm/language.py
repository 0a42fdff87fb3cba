"""Language of texts: the mean of hashed subword embeddings, a linear softmax, stochastic gradient descent in numpy.

Subwords are three and four bytes of the text in lower case. As mean and softmax are linear up to the logits, the
trained tables are multiplied once and a text's logits are the mean of one row per subword. A temperature and a
threshold, calibrated on a part of the fitted rows that no step saw, say which predictions to reject.

Null texts and texts without a letter are `und` with score 0. Columns other than those named aren't read. Without
labelled rows every text is `und`.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copart.llm.common import _LOWER, bounded_sample, fresh, pieces, ship_package, table
from copart.llm.quality import fold_of

#: Rows of the embedding table, its width, labelled rows that are fitted (smallest hashes of their ids), passes.
BITS, WIDTH, FIT_ROWS, PASSES = 15, 16, 4000, 4
#: Share of right predictions that calibration may reject.
REJECT = 0.005


def subwords(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Table rows of all texts' subwords, and row offsets into them."""
    t = _LOWER[data].astype(np.uint32)
    n = len(t)
    rows = len(offsets) - 1
    if n < 3:
        return np.zeros(0, np.int64), np.zeros(rows + 1, np.int64)
    three = (t[:-2] * np.uint32(0x9E3779B1) + t[1:-1] * np.uint32(0x85EBCA77) + t[2:] * np.uint32(0xC2B2AE3D)).astype(np.uint32)
    four = np.zeros(n - 2, np.uint32)
    four[:-1] = three[:-1] * np.uint32(0x27D4EB2F) + t[3:] * np.uint32(0x165667B1)
    both = np.empty((n - 2, 2), np.int64)
    both[:, 0] = ((three ^ (three >> np.uint32(15))) * np.uint32(0x2C1B3C6D)) >> np.uint32(32 - BITS)
    both[:, 1] = ((four ^ (four >> np.uint32(15))) * np.uint32(0x297A2D39)) >> np.uint32(32 - BITS)
    left = np.repeat(offsets[1:], np.diff(offsets))[: n - 2] - np.arange(n - 2)  # bytes to the end of the row
    kept = np.stack([left >= 3, left >= 4], 1)
    count = np.append(0, np.cumsum(kept.sum(1)))
    return both[kept], count[np.minimum(offsets, n - 2)]


@dataclass
class Model:
    langs: list[str]
    table: np.ndarray  # logits of one subword
    bias: np.ndarray
    sharp: float  # inverse temperature
    least: float  # accepted from this confidence on

    def logits(self, texts: pa.Array) -> np.ndarray:
        out = []
        for _, _, data, offsets in pieces(texts, 1 << 18):
            number, begin = subwords(data, offsets)
            total = np.zeros((len(number) + 1, len(self.langs)))
            np.cumsum(self.table[number], axis=0, out=total[1:])
            out.append((total[begin[1:]] - total[begin[:-1]]) / np.maximum(1, np.diff(begin))[:, None] + self.bias)
        return np.concatenate(out) if out else np.zeros((0, len(self.langs)))

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        lettered = np.array([any(map(str.isalpha, x.as_py())) if x.is_valid else False for x in texts], bool)
        if not self.langs:
            return ["und"] * len(texts), np.zeros(len(texts))
        p = _softmax(self.logits(texts) * self.sharp)
        best = p.argmax(1) if len(p) else np.zeros(0, int)
        return [self.langs[k] if x else "und" for k, x in zip(best, lettered, strict=True)], np.where(lettered, p.max(1, initial=0), 0.0)


def _softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(1, keepdims=True)) if len(x) else x
    return e / e.sum(1, keepdims=True) if len(x) else x


def fit(texts: pa.Array, langs: list[str], seed: int = 5, rate: float = 2.0) -> Model:
    names = sorted(set(langs))
    if not names:
        return Model([], np.zeros((1 << BITS, 0), np.float32), np.zeros(0), 1.0, 0.0)
    of = np.array([names.index(x) for x in langs])
    rows = []
    for at, to, data, offsets in pieces(texts):
        number, begin = subwords(data, offsets)
        for r in range(to - at):
            ids, count = np.unique(number[begin[r] : begin[r + 1]], return_counts=True)
            rows.append((ids, count / max(1, count.sum())))
    draw = np.random.default_rng(seed)
    embed = draw.normal(0, 0.1, (1 << BITS, WIDTH))
    out, bias = np.zeros((WIDTH, len(names))), np.zeros(len(names))
    order = draw.permutation(len(rows))
    held, seen = order[: len(order) // 8], order[len(order) // 8 :]
    steps = PASSES * len(seen)
    for k in range(steps):
        r = seen[draw.integers(len(seen))]
        ids, share = rows[r]
        now = rate * (1 - k / steps)
        mean = share @ embed[ids]
        p = np.exp((x := mean @ out + bias) - x.max())
        p /= p.sum()
        p[of[r]] -= 1
        back = out @ p
        out -= now * np.outer(mean, p)
        bias -= 0.1 * now * p
        embed[ids] -= now * (share * 50)[:, None] * back  # one doc's shares are small
    model = Model(names, (embed @ out).astype(np.float32), bias, 1.0, 0.0)
    if len(held):
        logits = model.logits(texts.take(pa.array(np.sort(held))))
        truth = of[np.sort(held)]
        grid = [0.5, 1, 2, 4, 8, 16]
        loss = [-np.log(np.maximum(1e-12, _softmax(logits * s)[np.arange(len(truth)), truth])).mean() for s in grid]
        model.sharp = float(grid[int(np.argmin(loss))])
        p = _softmax(logits * model.sharp)
        right = p.max(1)[p.argmax(1) == truth]
        model.least = float(np.quantile(right, REJECT)) if len(right) else 0.0
    return model


def fit_on(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rows: int = FIT_ROWS) -> Model:
    """A model from at most `rows` texts with a language whose fold isn't 0."""
    few = docs.filter((fold_of(id_col) != 0) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    few = bounded_sample(few, id_col, [text_col, lang_col], rows)
    return fit(few[text_col].combine_chunks(), few[lang_col].to_pylist())


def identify(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """docs with lang_pred, score and rejected (confidence below the calibrated threshold) appended."""
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast(model)

    @F.arrow_udf("lang_pred string, score double, rejected boolean")
    def predict(texts: pa.Array) -> pa.Array:
        langs, p = shared.value.predict(texts)
        return pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(p, pa.float64()), pa.array(p < shared.value.least)], names=["lang_pred", "score", "rejected"])

    name = fresh(docs, "__lang")
    return docs.withColumn(name, predict(F.col(text_col))).select(*docs.columns, f"{name}.*")


def op7_language_id(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rows = docs.select("doc_id", "text", (F.coalesce(fold_of("doc_id"), F.lit(-1)) == 0).alias("held_out"))
    return identify(rows, fit_on(docs)).select("doc_id", "held_out", "lang_pred", "score", "rejected")
