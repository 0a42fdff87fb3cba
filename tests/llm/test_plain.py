"""Whole chains and scores against plain loops."""

from __future__ import annotations

import math
import zlib
from collections import defaultdict

import numpy as np
from copart import _tokenizer_assets
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from copart.llm import decontamination, language, lm_scoring, quality, secrets
from copart.llm.tokens import encoder
from test_operators import jaccard_components

DOCUMENTS = "doc_id long, text string, lang string, source string, n_chars long"


def write(spark, path, docs, labels, bench):
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in docs], DOCUMENTS).repartition(3).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")


def corpus():
    rng = np.random.default_rng(20)
    words = ["".join(rng.choice(list("abcdefghijklmnoprstuw"), rng.integers(2, 9))) for _ in range(900)]
    good = lambda n=80: " ".join(rng.choice(words, n))
    bad = lambda: " ".join(w.upper() + "!!! $$" for w in rng.choice(words, 40))
    key = "".join(rng.choice(list("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"), 44))
    item = good(30)
    texts = [good() if k % 3 else bad() for k in range(240)]
    base = good(100)
    texts += [base, base, base + " one more", base.replace(" ", "\n", 3) + " end of it"]
    texts += [good(20) + " " + item.upper() + " " + good(20), good() + " password = hunter2secret " + good(5), good() + f" {key} " + good(5), good() + " token: abcdef0123 AKIA" + "Z7Q2" * 5]
    texts += [None, "", " ", good(3000), "é ü " + good(40), "<|endoftext|> " + good(40)]
    labels = [(k, int(bool(k % 3)), 0) for k in range(240)] + [(7, 1, 1), (8, None, 0), (None, 1, 0)]
    return list(enumerate(texts)), labels, [(1, item), (2, None), (3, good(40))]


def plain_pipeline(spark, path):
    """The five decisions, text by text, with the models that the stages fit."""
    docs = spark.read.parquet(f"{path}/documents.parquet")
    weights = quality.fit_on(docs, spark.read.parquet(f"{path}/labels.parquet"))
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    one = lambda t: pa.array([t], pa.string())
    rows = [(i, t) for i, t in rows if quality.score(one(t), weights)[0] >= quality.ACCEPT]
    kept = {k for k, _, c in jaccard_components([t for _, t in rows]) if k == c}
    rows = [x for k, x in enumerate(rows) if k in kept]
    bench = spark.read.parquet(f"{path}/benchmark.parquet").filter("text is not null").collect()
    ix = decontamination.index([r.item_id for r in bench], pa.array([r.text for r in bench], pa.string()))
    rows = [(i, t) for i, t in rows if not decontamination.find(one(t), ix)]
    model = secrets.train_on(spark.createDataFrame(rows, "doc_id long, text string"))
    own, out = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), {}
    for i, t in rows:
        for s, _, e in sorted(secrets.find(one(t), model)[0], reverse=True):
            t = t[:s] + "[SECRET]" + t[e:]
        ids = np.append(own.encode(t or "", add_special_tokens=False).ids, 0).astype("<u4")
        head = len(ids) % 2048 or 2048
        out[i] = [(k, a, b - a, zlib.crc32(ids[a:b])) for k, (a, b) in enumerate(zip([0, *range(head, len(ids), 2048)], range(head, len(ids) + 1, 2048), strict=True))]
    return out


def test_the_whole_pipeline(spark, tmp_path):
    docs, labels, bench = corpus()
    write(spark, tmp_path, docs, labels, bench)
    placed = corpus_pipeline.run(spark, str(tmp_path)).toPandas()
    got = {i: sorted(map(tuple, g[["piece", "start", "length", "ids_crc32"]].to_numpy().tolist())) for i, g in placed.groupby("doc_id")}
    assert got == plain_pipeline(spark, str(tmp_path))
    assert not {241, 242, 243, 244} & set(got) and {240, 245, 246, 247, 251} <= set(got)
    assert not {k for k in range(240) if k % 3 == 0} & set(got)
    placed = placed.sort_values(["sequence_id", "offset"])
    assert (placed.groupby("sequence_id")["length"].cumsum() - placed["length"] == placed["offset"]).all() and placed.groupby("sequence_id")["length"].sum().max() <= 2048


def test_the_pipeline_on_odd_tables(spark, tmp_path):
    write(spark, f"{tmp_path}/none", [], [], [])
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0
    write(spark, f"{tmp_path}/nulls", [(1, None), (2, None), (3, "")], [(None, None, None)], [(None, None)])
    got = corpus_pipeline.run(spark, f"{tmp_path}/nulls").collect()
    assert sorted((r.doc_id, r.piece, r.length) for r in got) == [(1, 0, 1), (2, 0, 1), (3, 0, 1)]


def test_quality_equals_plain_loops(spark):
    docs, labels, _ = corpus()
    weights = quality.fit_on(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"))
    told = {}
    for i, q, _ in labels:
        if i is not None and q is not None and zlib.crc32(str(i).encode()) % 5:
            told[i] = min(q, told.get(i, q))
    alpha, beta, l1, l2 = 0.3, 1.0, 0.02, 0.1
    z, n, rows, size = defaultdict(float), defaultdict(float), [], 1 << quality.BITS

    def shares(text):
        data = np.frombuffer((text or "").encode(), np.uint8)
        number, _ = quality.features(data, np.array([0, len(data)]))
        out = defaultdict(float)
        for x in number.tolist():
            out[x] += quality.SCALE / len(number)
        return out | {size: 1.0}

    def weight(k):
        return 0.0 if abs(z[k]) <= l1 else -(z[k] - math.copysign(l1, z[k])) / ((beta + math.sqrt(n[k])) / alpha + l2)

    text_of = dict(docs)
    rows = [(shares(text_of[i]), told[i]) for i in sorted(told)]
    draw = np.random.default_rng(3)
    for _ in range(quality.PASSES):
        for r in draw.permutation(len(rows)).tolist():
            x, label = rows[r]
            w = {k: weight(k) for k in x}
            g = 1 / (1 + math.exp(-sum(w[k] * v for k, v in x.items()))) - label
            for k, v in x.items():
                step = (math.sqrt(n[k] + (g * v) ** 2) - math.sqrt(n[k])) / alpha
                z[k] += g * v - step * w[k]
                n[k] += (g * v) ** 2
    got = quality.score(pa.array([t for _, t in docs], pa.string()), weights)
    for (_, t), p in zip(docs, got, strict=True):
        assert p == pytest.approx(1 / (1 + math.exp(-sum(weight(k) * v for k, v in shares(t).items()))), abs=1e-4)


def test_language_equals_plain_loops():
    rng = np.random.default_rng(21)
    vocab = {"en": "the and of that house water".split(), "de": "der und ist nicht haus wasser".split()}
    langs = ["en", "de"] * 80
    model = language.fit(pa.array([" ".join(rng.choice(vocab[g], 30)) for g in langs]), langs)
    texts = ["The house", "nicht das Haus", "é", "ab", None, "", "12 34", "x" * 3000, "der the"]
    names, scores = model.predict(pa.array(texts, pa.string()))
    for text, name, score in zip(texts, names, scores, strict=True):
        data = (text or "").encode()
        logits = model.bias.copy()
        low = np.frombuffer(bytes(c + 32 if 65 <= c <= 90 else c for c in data), np.uint8)
        number, _ = language.subwords(low, np.array([0, len(low)]))
        assert len(number) == max(0, len(data) - 2) + max(0, len(data) - 3)
        for k in number:
            logits = logits + model.table[k] / len(number)
        p = np.exp(model.sharp * logits) / np.exp(model.sharp * logits).sum()
        if text and any(map(str.isalpha, text)):
            assert name == model.langs[int(p.argmax())] and score == pytest.approx(p.max(), abs=1e-6)
        else:
            assert name == "und" and score == 0


def test_lm_texts_are_encoded_once():
    """What _code keeps is what every later step of the job reads, without the texts."""
    enc = encoder()
    texts = [None, "", "one", "the cat sat <|endoftext|> on the mat " * 50, "é ñ Ü", "x" * 5000]
    rows = pa.RecordBatch.from_arrays([pa.array(range(6)), pa.array([False] * 6), pa.array(texts)], names=["doc_id", "held_out", "text"])
    out = list(lm_scoring._code(iter([rows, rows.slice(2, 2), rows.slice(0, 0)]), None))
    assert [len(b) for b in out] == [6, 2, 0]
    got = [ids[a:b].tolist() for b in out for ids, o in lm_scoring._coded(b.column(3), enc.size) for a, b in zip(o, o[1:], strict=False)]
    want = [enc.one(t or "").tolist() for t in texts]
    assert got == want + want[2:4]


def test_lm_gradient_is_the_slope_of_the_loss():
    """By small steps along each weight; ids come once each."""
    rng = np.random.default_rng(31)
    ids, offsets = rng.integers(0, 30, 90).astype(np.uint32), np.array([0, 40, 90])
    x, y, opens, _ = lm_scoring.blocks_of(ids, offsets, 30)
    key, n = np.unique(x[y >= 0].astype(np.int64) * 31 + y[y >= 0], return_counts=True)
    group = np.arange(31)
    pairs = lm_scoring.pairs_of(group, np.bincount(key % 31, weights=n, minlength=31), (key // 31, key % 31, n.astype(float), np.zeros(len(n))), (key[:0], key[:0], n[:0]))
    w = lm_scoring.weights(ids, offsets, pairs, 30, steps=20)
    grad, at, de = lm_scoring._gradient(w, pairs, x, y, opens, np.arange(len(x)), run=2)
    assert at.tolist() == sorted(set(x[:].ravel()))
    grad["e"] = np.zeros_like(w["e"])
    grad["e"][at] = de

    def loss(v):
        told = lm_scoring._attend(lm_scoring.model_of(v, pairs), np.concatenate([x[:1], x]), opens, group[np.maximum(y, 0).ravel()])
        return -told[y.ravel() >= 0].astype(float).mean()

    for name, g in grad.items():
        way = (np.sign(g) * (np.abs(g) > 0)).astype(np.float32)
        if name == "near":
            way *= lm_scoring._MASK == 0
        step = np.float32(2e-3)
        slope = (loss(w | {name: w[name] + step * way}) - loss(w | {name: w[name] - step * way})) / (2 * step)
        assert slope == pytest.approx((g * way).sum(), rel=0.03, abs=1e-4), name


def test_attention_does_the_work():
    """An id that repeats the one six places before can only be told by attention: without its output, or without what it
    attends to, the same model is far worse."""
    rng = np.random.default_rng(22)
    ids = rng.integers(0, 24, (220, 60)).astype(np.uint32)
    for k in range(6, 60):
        ids[:, k] = np.where(rng.random(220) < 0.9, ids[:, k - 6], ids[:, k])
    flat, offsets, end = ids.ravel(), np.arange(0, 220 * 60 + 1, 60), 24
    x, y, _, _ = lm_scoring.blocks_of(flat, offsets, end)
    key, n = np.unique(x[y >= 0].astype(np.int64) * 25 + y[y >= 0], return_counts=True)
    group = np.arange(25)
    by_id = np.bincount(key % 25, weights=n, minlength=25)
    pairs = lm_scoring.pairs_of(group, by_id, (key // 25, key % 25, n.astype(float), np.full(len(n), 0.0)), (key[:0], key[:0], n[:0]))
    w = lm_scoring.weights(flat[: 200 * 60], offsets[:201], pairs, end, steps=900)
    held = flat[200 * 60 :], np.arange(0, 20 * 60 + 1, 60)
    whole = lm_scoring.score_ids(lm_scoring.model_of(w, pairs), *held, end).sum()
    blind = lm_scoring.score_ids(lm_scoring.model_of(w | {"v": np.zeros_like(w["v"])}, pairs), *held, end).sum()
    none = lm_scoring.score_ids(lm_scoring.model_of(w | {"o": np.zeros_like(w["o"])}, pairs), *held, end).sum()
    assert whole > 0.75 * none and whole > 0.75 * blind  # logarithms: closer to nought
