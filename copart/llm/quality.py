"""Quality of texts: logistic regression on hashed word n-grams, trained by follow-the-regularised-leader.

Features are one and two words as they stand, and one to three word shapes (letters, capitals, digits and marks with
repeats taken together, and whether a word repeats the one before), hashed into one table. A text's value of a
feature is its share of the text's n-grams, so a score is a sparse dot product.

Null and empty texts have no n-grams and get the bias alone. Without labels every score is 0.5. Repeated rows are
scored each. Columns other than those named aren't read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copart.llm.common import _SPACE, bounded_sample, fmix, pieces, ship_package, table, words_of

#: Table of weights, labelled rows that are fitted (smallest hashes of their ids), passes, and the accepting score.
BITS, FIT_ROWS, PASSES, ACCEPT = 18, 5000, 3, 0.3
SCALE = 20.0
_AS_IS = np.arange(256, dtype=np.uint8)
_SHAPE = np.arange(256, dtype=np.uint8)
_SHAPE[97:123], _SHAPE[65:91], _SHAPE[48:58], _SHAPE[128:] = ord("a"), ord("A"), ord("9"), ord("a")


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers of all rows' n-grams, and row offsets into them."""
    words, first, _, _ = words_of(data, offsets, fold=_AS_IS)
    rows = len(offsets) - 1
    if not len(words):
        return np.zeros(0, np.int64), np.zeros(rows + 1, np.int64)
    shape = _SHAPE[data]
    kept = np.ones(len(data), bool)
    kept[1:] = (shape[1:] != shape[:-1]) | _SPACE[data[1:]]
    cuts = offsets[(offsets > 0) & (offsets < len(data))]
    kept[cuts] = True
    shapes, _, _, _ = words_of(shape[kept], np.append(0, np.cumsum(kept))[offsets], fold=_AS_IS)
    row = np.repeat(np.arange(rows), np.diff(first))
    after = np.zeros(len(words), bool)
    after[1:] = row[1:] == row[:-1]
    again = after.copy()
    again[1:] &= words[1:] == words[:-1]
    shapes = shapes ^ np.where(again, np.uint64(0xD6E8FEB86659FD93), np.uint64(0))
    third = after.copy()
    third[1:] &= after[:-1]
    k1, k2, k3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
    grams = [words, fmix(words[1:] * k1 + words[:-1] * k2)[after[1:]], fmix(shapes + k1), fmix(shapes[1:] * k1 + shapes[:-1] * k3)[after[1:]]]
    of = [row, row[after], row, row[after]]
    if len(words) > 2:
        grams.append(fmix(shapes[2:] * k1 + shapes[1:-1] * k2 + shapes[:-2] * k3)[third[2:]])
        of.append(row[2:][third[2:]])
    number, of = (np.concatenate(grams) >> np.uint64(64 - BITS)).astype(np.int64), np.concatenate(of)
    order = np.argsort(of, kind="stable")
    return number[order], np.append(0, np.cumsum(np.bincount(of, minlength=rows)))


def fit(texts: pa.Array, labels: np.ndarray, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1, seed: int = 3) -> np.ndarray:
    """Weights, the bias last. Rows are visited in a seeded order."""
    size = 1 << BITS
    z, n, w = np.zeros(size + 1), np.zeros(size + 1), np.zeros(size + 1)
    rows: list[tuple[np.ndarray, np.ndarray]] = []
    for at, to, data, offsets in pieces(texts):
        number, begin = features(data, offsets)
        for r in range(to - at):
            ids, count = np.unique(number[begin[r] : begin[r + 1]], return_counts=True)
            rows.append((np.append(ids, size), np.append(count * (SCALE / max(1, count.sum())), 1.0)))
    draw = np.random.default_rng(seed)
    for _ in range(PASSES):
        for r in draw.permutation(len(rows)).tolist():
            ids, x = rows[r]
            zi, ni = z[ids], n[ids]
            wi = np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(ni)) / alpha + l2))
            w[ids] = wi
            g = (1 / (1 + np.exp(-np.clip(wi @ x, -35, 35))) - labels[r]) * x
            step = (np.sqrt(ni + g * g) - np.sqrt(ni)) / alpha
            z[ids] = zi + g - step * wi
            n[ids] = ni + g * g
    return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((beta + np.sqrt(n)) / alpha + l2)).astype(np.float32)


def score(texts: pa.Array, weights: np.ndarray) -> np.ndarray:
    out = []
    for at, to, data, offsets in pieces(texts):
        number, begin = features(data, offsets)
        total = np.append(0.0, np.cumsum(weights[number], dtype=np.float64))
        count = np.diff(begin)
        out.append(weights[-1] + (total[begin[1:]] - total[begin[:-1]]) * SCALE / np.maximum(1, count))
    return 1 / (1 + np.exp(-np.clip(np.concatenate(out), -35, 35))) if out else np.zeros(0)


def fold_of(id_col: str) -> Column:
    return F.pmod(F.crc32(F.encode(F.col(id_col).cast("string"), "UTF-8")), F.lit(5))


def fit_on(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", rows: int = FIT_ROWS) -> np.ndarray:
    """Weights from at most `rows` labelled ids whose fold isn't 0. An id with several labels counts as its smallest, one with
    several texts as its smallest text."""
    told = labels.filter((fold_of(id_col) != 0) & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("__id")).agg(F.min(F.col(label_col).cast("double")).alias("__label"))
    few = told.orderBy(F.xxhash64("__id"), "__id").limit(rows)
    texts = docs.select(F.col(id_col).alias("__key"), F.coalesce(F.col(text_col), F.lit("")).alias("__text"))
    got = bounded_sample(texts.join(F.broadcast(few), F.col("__key") == F.col("__id")).select("__key", "__text", "__label"), "__key", ["__text", "__label"], rows)
    return fit(got["__text"].combine_chunks(), got["__label"].to_numpy())


def scorer(spark, weights: np.ndarray):
    """A column function: the score of a text column."""
    ship_package(spark)
    shared = spark.sparkContext.broadcast(weights)

    @F.arrow_udf("double")
    def quality(texts: pa.Array) -> pa.Array:
        return pa.array(score(texts, shared.value), pa.float64())

    return quality


def op8_quality(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    quality = scorer(spark, fit_on(docs, table(spark, sf_dir, "labels")))
    out = docs.select("doc_id", (F.coalesce(fold_of("doc_id"), F.lit(-1)) == 0).alias("held_out"), quality("text").alias("score"))
    return out.withColumn("predicted", (F.col("score") >= ACCEPT).cast("int"))
