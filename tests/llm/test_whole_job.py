"""Operators do their whole job: cases that a bounded version of each would lose."""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa

from copart.llm import decontamination, lm_scoring, secrets


def letters(rng, n):
    return "".join(rng.choice(list("abcdefghijklmnop "), n))


def test_short_items_are_found_beside_a_long_one():
    rng = np.random.default_rng(3)
    items = [letters(rng, n) for n in (3000, 30, 37, 44, 51, 58, 65, 72, 80)]
    texts, want = ["zz"], set()
    for _ in range(30):
        for i, item in enumerate(items[1:], 1):
            want.add((len(texts), i, 0, len(item), 0))
            texts.append(item + letters(rng, rng.integers(0, 40)))
    texts.append(items[0])
    want.add((len(texts) - 1, 0, 0, 3000, 0))
    for i in (1, 8):
        want |= {(len(texts), i, 0, len(items[i]), 0), (len(texts), i, len(items[i]) + 1, 2 * len(items[i]) + 1, 0)}
        texts.append(f"{items[i]}|{items[i]}")
    ix = decontamination.index(list(range(len(items))), pa.array(items))
    assert set(decontamination.find(pa.array(texts), ix)) == want
    assert {(r, *x[1:]) for r, t in enumerate(texts) for x in decontamination.find(pa.array([t]), ix)} == want


def test_lm_learns_from_all_training_rows(spark, monkeypatch):
    rng = np.random.default_rng(4)
    words = ["".join(rng.choice(list("abcdefgh"), rng.integers(2, 7))) for _ in range(60)]
    docs = spark.createDataFrame([(i, " ".join(rng.choice(words, rng.integers(1, 60)))) for i in range(60)], "doc_id long, text string").repartition(3)
    monkeypatch.setattr(lm_scoring, "TRAIN_ROWS", 3)
    monkeypatch.setattr(lm_scoring, "weights", functools.partial(lm_scoring.weights, steps=5))
    averaged, seen = lm_scoring._averaged, []

    def spy(rows, w, pairs, path):
        out = averaged(rows, w, pairs, path)
        moved = np.flatnonzero((out["e"] != w["e"]).any(1))
        seen.append((moved, np.flatnonzero(pairs.row)))
        return out

    monkeypatch.setattr(lm_scoring, "_averaged", spy)
    whole = {r.doc_id: r.score for r in lm_scoring.score(docs).collect()}
    moved, used = seen[0]
    assert len(used) > 60 and np.isin(used, moved).mean() > 0.95  # the sample's three rows hold few of them
    monkeypatch.setattr(lm_scoring, "PAIRS", 40)
    joined = {r.doc_id: r.score for r in lm_scoring.score(docs).collect()}
    assert all(abs(joined[i] - whole[i]) < 1e-3 * abs(whole[i]) for i in whole)


def test_the_rest_of_a_run_beside_a_base_span_is_scored(spark, small):
    rng = np.random.default_rng(8)
    model = secrets.train_on(spark.read.parquet(f"{small}/documents.parquet"))
    some = lambda n: "".join(rng.choice(list("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"), n))
    key = "AKIA" + "Q7RZ2M5KXW3T9PLB"
    rest = [some(40) for _ in range(20)]
    alone = secrets.find(pa.array(rest), model)
    beside = secrets.find(pa.array([f"{key}/{r}" for r in rest]), model)
    assert sum(map(bool, alone)) > 15
    for a, b in zip(alone, beside, strict=True):
        assert any(s == 0 and e == 20 for s, _, e in b)
        assert not a or b[-1][2] == 61
