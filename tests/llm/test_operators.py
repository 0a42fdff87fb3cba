"""Each operator against brute force, on planted cases, and on odd inputs: nulls, empty and long texts, ties, repeats,
empty tables, columns with clashing names."""

from __future__ import annotations

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from copart import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from copart.llm import decontamination, embedding_dedup, language, lm_scoring, ngram_join, packing, quality, secrets, sharding, url_filter
from copart.llm.common import components
from copart.llm.tokens import encoder

ODD = [None, "", " ", "one", "a b c d", "a b c d e", "é ñ Ü", "x" * 50_000, "tab\tand\nline  two spaces ", "word " * 3000, "same text here again now", "same text here again now"]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, id long, rep long, n long, row long, label int, host string, __id long"


def docs_of(spark, texts, lang="en"):
    rows = [(i, t, lang, "s", 0, 1, 2, 3, 4, 5, "h", 6) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def test_encoder_equals_plain():
    enc = encoder()
    own = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = [*ODD[:9], "<|endoftext|>", "<|endoftext|><|endoftext|>", "a<|endoftext|>b", "a <|endoftext|> b", " <|endoftext|>  ", "<|endoftext|", "x <|ENDOFTEXT|> <|endoftext |>", "é<|endoftext|>\n\n y", "  a", "a\n b", "foo \nbar", "x \n \n y", "it's  \tok", "é  b", "a ", " a", "a\xa0 b", "<|endoftext|> x"]
    got = [ids[o[i] : o[i + 1]] for at, to, ids, o in enc.column(pa.array(texts, pa.string())) for i in range(to - at)]
    assert len(got) == len(texts)
    for t, g in zip(texts, got, strict=True):
        assert own.encode(t or "", add_special_tokens=False).ids == g.tolist() == enc.one(t or "").tolist()
    rng = np.random.default_rng(4)
    parts = ["<|endoftext|>", " ", "  ", "a", "word", "é", "\n", "\t", "'s", "1234", "\xa0", "\u2003", "日本", "!?", "<|", "|>", "🙂", "\x85"]
    texts = ["".join(rng.choice(parts, rng.integers(0, 30))) for _ in range(500)]
    got = [ids[o[i] : o[i + 1]].tolist() for at, to, ids, o in enc.column(pa.array(texts, pa.string())) for i in range(to - at)]
    assert got == [own.encode(t, add_special_tokens=False).ids for t in texts]


def test_packing(spark):
    texts = [*ODD, "a <|endoftext|> b"] + [" ".join(f"w{i}x{j}" for j in range(i % 900)) for i in range(60)]
    docs = docs_of(spark, texts)
    own = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    out = packing.pack(docs).toPandas()
    want = {}
    for i, t in enumerate(texts):
        ids = np.append(own.encode(t or "", add_special_tokens=False).ids, 0).astype("<u4")
        head = len(ids) % 2048 or 2048
        bounds = [0, *range(head, len(ids) + 1, 2048)]
        want[i] = [(a, b - a, zlib.crc32(ids[a:b])) for a, b in zip(bounds, bounds[1:], strict=False)]
    assert {i: [tuple(x) for x in g.sort_values("piece")[["start", "length", "ids_crc32"]].to_numpy().tolist()] for i, g in out.groupby("doc_id")} == want
    out = out.sort_values(["sequence_id", "offset"])
    fill = out.groupby("sequence_id")["length"].sum()
    assert fill.max() <= 2048 and (out.groupby("sequence_id")["length"].cumsum() - out["length"] == out["offset"]).all()
    assert len(fill) <= math.ceil(out["length"].sum() / 2048) + 2
    made = packing.sequences(docs, packing.pack(docs)).toPandas()
    assert sorted(map(len, made["ids"])) == sorted(fill.tolist())
    assert packing.pack(docs.limit(0)).count() == 0
    split = packing.pack(docs, node_items=4).toPandas()  # nodes in parts: no piece lost, no sequence overfull or with a gap
    assert sorted(split[["doc_id", "piece", "length", "ids_crc32"]].itertuples(index=False)) == sorted(out[["doc_id", "piece", "length", "ids_crc32"]].itertuples(index=False))
    split = split.sort_values(["sequence_id", "offset"])
    assert (split.groupby("sequence_id")["length"].cumsum() - split["length"] == split["offset"]).all() and split.groupby("sequence_id")["length"].sum().max() <= 2048
    same = packing.pack(spark.createDataFrame([(i, "x " * 1500) for i in range(40)], "doc_id long, text string").repartition(9)).toPandas()
    assert same["sequence_id"].nunique() == 40 and (same["offset"] == 0).all()  # no two fit together


def test_best_fit_is_tight():
    rng = np.random.default_rng(0)
    n = rng.integers(1, 2049, 5000)
    where, offset, fill = packing.best_fit(n, 2048)
    assert max(fill) <= 2048 and len(fill) <= 1.02 * n.sum() / 2048 + 1
    assert len(set(zip(where.tolist(), offset.tolist(), strict=True))) == len(n)


def jump(key, n):
    key, b, j = key & (2**64 - 1), -1, 0
    while j < n:
        b, key = j, (key * 2862933555777941757 + 1) % 2**64
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def test_sharding(spark):
    df = docs_of(spark, ODD * 20).union(spark.createDataFrame([(None, "x", *[None] * 10), (-5, None, *[None] * 10), (2**62, "y", *[None] * 10)], SCHEMA))
    out = sharding.shard(df).toPandas()
    assert len(out) == len(ODD) * 20 + 3
    for r in out.itertuples():
        key = 0 if r.doc_id != r.doc_id else int(r.doc_id)
        if abs(key) < 2**53:
            assert (r.shard, r.grown_shard) == (jump(key, 40), jump(key, 41))
    assert set(out[out.shard != out.grown_shard].grown_shard) <= {40}
    for _, g in out.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))
    same = out[out.doc_id == 7].iloc[0]
    assert same["size"] == 50_016 and same["text_crc32"] == zlib.crc32(b"x" * 50_000)
    assert sharding.shard(df.limit(0)).count() == 0


def test_url_rules(spark):
    urls = {
        "https://WWW.Example.com/en/1?x": ("www.example.com", "/en/1", "www.example.com/en/", "allow"), "http://a.example.com/en/": ("a.example.com", "/en/", "example.com/en/", "block"), "http://example.com": ("example.com", "", None, None),
        "http://x.net/es/5#t": ("x.net", "/es/5", "net/es/", "block"), "http://notnet/es/": ("notnet", "/es/", None, None), "no url": ("", "", None, None), None: ("", "", None, None), "http://a.com/": ("a.com", "/", "com/", "allow"), "": ("", "", None, None),
    }
    df = spark.createDataFrame([(i, u, "clash") for i, u in enumerate(urls)], "page_id long, url string, host string")
    out = {r.page_id: r for r in url_filter.filter_urls(df, url_filter.RULES).collect()}
    for i, (host, path, rule, verdict) in enumerate(urls.values()):
        assert (out[i].host, out[i].path, out[i].rule) == (host, path, rule) and (verdict is None or out[i].verdict == verdict)
        assert out[i].verdict in ("allow", "block")
    assert url_filter.filter_urls(df.limit(0), url_filter.RULES).count() == 0


def test_url_tree_learns_a_bad_branch(spark):
    rows = [("h.org", f"/spam/{i}", 1 if i < 30 else None) for i in range(60)] + [("h.org", f"/news/{i}", 0 if i < 30 else None) for i in range(60)]
    told = url_filter.judged(url_filter.templates(spark.createDataFrame(rows, "host string, path string, label int"))).collect()
    assert {(r.template[0], r.verdict) for r in told} == {("spam", "block"), ("news", "allow")}
    assert url_filter.merge_names(["a", "b", "c"], [[9, 0, 1], [8, 0, 1], [0, 9, 1]]) == ["a|b", "a|b", "c"]


def plain_templates(rows):
    """(host, segments) -> (template, purity, verdict), by loops over all URLs."""
    u = url_filter
    paths, told = Counter(), Counter()
    for host, path, label in rows:
        key = (host, tuple(s for s in path.split("/") if s))
        paths[key] += 1
        told[key, label] += 1
    tree = {k: () for k in paths}
    for d in range(1, 1 + max(len(k[1]) for k in paths)):
        every, child = Counter(), Counter()
        for (host, segs), t in tree.items():
            every[host, t] += paths[host, segs]
            if len(segs) >= d:
                child[host, t, segs[d - 1]] += paths[host, segs]
        for (host, segs), t in list(tree.items()):
            if len(segs) >= d:
                n = child[host, t, segs[d - 1]]
                tree[host, segs] = (*t, segs[d - 1] if n >= u.LEAST and n >= u.SHARE * every[host, t] else "*")
    for d in range(max(len(k[1]) for k in paths), 0, -1):
        family = {}
        for key, t in tree.items():
            if len(t) >= d:
                c = family.setdefault((key[0], t[: d - 1], t[d:]), {}).setdefault(t[d - 1], [0, 0, 0])
                for j, label in enumerate((1, 0, None)):
                    c[j] += told[key, label]
        for key, t in list(tree.items()):
            if len(t) >= d:
                names = family[key[0], t[: d - 1], t[d:]]
                new = dict(zip(names, u.merge_names(list(names), list(names.values())), strict=True)) if len(names) > 1 else {}
                tree[key] = (*t[: d - 1], new.get(t[d - 1], t[d - 1]), *t[d:])
    bad, good = sum(n for (_, l), n in told.items() if l == 1), sum(n for (_, l), n in told.items() if l == 0)
    prior, own = u.WEIGHT * bad / max(1, bad + good), {}
    for key, t in tree.items():
        c = own.setdefault((key[0], t), [0, 0])
        c[0] += told[key, 1]
        c[1] += told[key, 1] + told[key, 0]
    out = {}
    for key, t in tree.items():
        b, n = own[key[0], t]
        purity = (b + prior) / (n + u.WEIGHT)
        out[key] = (t, round(purity, 9), "block" if purity >= u.PURE and n >= u.EVIDENCE else "allow")
    return out


def test_url_tree_equals_plain_loops(spark):
    rng = np.random.default_rng(18)
    rows = []
    for _ in range(1500):
        segs = [str(rng.choice(["spam", "news", "shop", "tag", f"x{rng.integers(300)}"])) for _ in range(int(rng.choice([0, 1, 2, 3, 6, 7])))]
        label = None if rng.random() < 0.4 else int("spam" in segs[3:] or "spam" in segs[:1])
        rows.append((str(rng.choice(["a.org", "b.org", ""])), "/" + "/".join(segs) + ("/" if rng.random() < 0.2 else ""), label))
    rows += [("deep.org", "/" + "/".join(f"s{k}" for k in range(40)), 1)] * 2 + [("c.org", "/a" * 9 + f"/{'spam' if k % 2 == 0 else 'news'}/y" + "z" * 60, int(k % 2 == 0)) for k in range(60)]
    got = url_filter.judged(url_filter.templates(spark.createDataFrame(rows, "host string, path string, label int"))).collect()
    assert {(r.host, tuple(r.segments)): (tuple(r.template), round(r.purity, 9), r.verdict) for r in got} == plain_templates(rows)
    assert {r.verdict for r in got if r.host == "c.org"} == {"block", "allow"}  # apart only in the tenth segment


def test_secrets(spark, small):
    rng = np.random.default_rng(3)
    random = "".join(rng.choice(list("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"), 40))
    plain = " ".join("the quick brown foxes jumped over internationalization considerations again".split() * 40)
    texts = [*ODD, f'é token = "abc123def" x AKIA{"Q7" * 8} and {"0af3" * 8} end', f"before {random} after", plain, "secret: token = abcdef", "PASSWORD:x"]
    docs = docs_of(spark, texts)
    model = secrets.train_on(spark.read.parquet(f"{small}/documents.parquet"))
    out = {r.doc_id: r.spans for r in secrets.scan(docs, model).collect()}
    n = len(ODD)
    assert [(s.kind, s.begin, s.end) for s in out[n]] == [("assign", 2, 20), ("access", 24, 44), ("hex", 49, 81)]
    assert [(s.kind, s.begin, s.end) for s in out[n + 1]] == [("random", 7, 47)]
    assert not out[n + 2] and not out[n + 4] and not any(out[i] for i in range(n))
    assert not out[n + 3]  # the first match takes the word `token`, and its value is too short
    clean = {r.doc_id: r.text for r in secrets.redact(docs, model).collect()}
    assert random not in clean[n + 1] and clean[n + 2] == texts[n + 2] and clean[0] is None and "AKIA" not in clean[n]
    assert secrets.scan(docs.limit(0), model).count() == 0


def jaccard_components(texts):
    sets = []
    for t in texts:
        w = words(t)
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    up = list(range(len(texts)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                up[b] = a
    return [(i, len(sets[i]), find(i)) for i in range(len(texts))]


def test_ngram_join(spark):
    rng = np.random.default_rng(5)
    texts = list(ODD)
    shared = " ".join(f"s{k}" for k in range(60))
    for k in range(25):
        base = [f"w{x}" for x in rng.integers(0, 5000, 120)]
        texts.append(" ".join(base))
        for change in (1, 3, 5, 7, 9):
            copy = list(base)
            for p in rng.choice(120, change, replace=False):
                copy[p] = f"z{rng.integers(10**6)}"
            texts.append(" ".join(copy))
        texts.append(shared + " " + " ".join(f"q{x}" for x in rng.integers(0, 10**6, 40)))
    texts += [texts[20]] * 5
    got = sorted(tuple(r) for r in ngram_join.near_duplicates(docs_of(spark, texts)).collect())
    assert got == jaccard_components(texts)
    for tokens in (40, 400):  # many blocks: partners and groups lie in different ones
        assert sorted(tuple(r) for r in ngram_join.near_duplicates(docs_of(spark, texts), block_tokens=tokens).collect()) == got
    assert ngram_join.near_duplicates(docs_of(spark, ["a"]).limit(0)).count() == 0
    kept = ngram_join.keep_one(docs_of(spark, texts))
    assert sorted(r.doc_id for r in kept.collect()) == [i for i, _, c in got if i == c] and kept.columns == docs_of(spark, ["a"]).columns


def test_signature_tree_prunes_nothing_similar():
    rng = np.random.default_rng(6)
    sets = []
    for _ in range(40):
        base = np.unique(rng.integers(0, 2**40, 200, dtype=np.uint64) << np.uint64(24))
        sets += [base] + [np.unique(np.append(base[rng.random(len(base)) > c], rng.integers(0, 2**40, 20, dtype=np.uint64) << np.uint64(24))) for c in (0.02, 0.1, 0.2)]
    sets.sort(key=len)
    want = {(i, j) for j in range(len(sets)) for i in range(j) if ngram_join.similar(sets[i], sets[j], 0.75)}
    tree = ngram_join.Tree(sets)
    got = {(i, j) for a, b in tree.pairs(0.75) for i, j in zip(a.tolist(), b.tolist(), strict=True)}
    assert want <= got and len(got) < 2 * len(want) and tree.pruned > 0.5 * tree.seen > 10 * len(got)


def test_roots_prune_blocks_and_nothing_similar():
    rng = np.random.default_rng(7)
    base = [np.unique(rng.integers(0, 2**64 - 1, n, dtype=np.uint64)) for n in rng.integers(3, 400, 300)]
    other = [np.unique(np.append(s[rng.random(len(s)) > 0.1], rng.integers(0, 2**64, len(s) // 20, dtype=np.uint64))) for s in base]
    nodes, own = [], {}
    for k in range(0, 300, 10):
        root = np.zeros(1 << 18, bool)
        for s in base[k : k + 10]:
            root[(s >> np.uint64(46)).view(np.int64)] = True
        own |= {i: k for i in range(k, k + 10)}
        nodes.append({"block": k, "low": min(map(len, base[k : k + 10])), "high": max(map(len, base[k : k + 10])), "group": k, "most": 1, "next": 1, "root": np.packbits(root).tobytes()})
    roots, told = ngram_join.Roots(nodes), 0
    for i, s in enumerate(other):
        places = ngram_join._places(ngram_join._short(ngram_join.looked_up(s, 0.75)))
        wanted = roots.wanted([len(s)], [len(places)], [-1], [-1 - i], [1], 0.75)[0]
        got = roots.block[roots.count(places) >= wanted].tolist()
        told += len(got)
        assert own[i] in got or not ngram_join.similar(base[i], s, 0.75)
    assert told < 330  # of 9,000 pairs of a set and a block


def test_components_of_a_long_path(spark):
    rows = [(k, k + 1) for k in range(60)] + [(100, 200), (200, 300), (7, 7)]
    got = {r.node: r.component for r in components(spark.createDataFrame(rows, "a long, b long")).collect()}
    assert got == {k: 0 for k in range(61)} | {100: 100, 200: 100, 300: 100}


def test_lm_scoring(spark):
    texts = ODD + ["the cat sat on the mat"] * 30 + ["The dog sat"] * 30
    out = {r.doc_id: r for r in lm_scoring.score(docs_of(spark, texts)).collect()}
    count = Counter()
    for i, t in enumerate(texts):
        if zlib.crc32(str(i).encode()) % 5 != 1:
            count.update([*words(t), None])
    total, below = sum(count.values()), sum(count.values()) + 0.5 * (len(count) + 1)
    for i, t in enumerate(texts):
        w = [*words(t), None]
        base = sum(math.log10((count[x] + 0.5) / below) for x in w)
        assert out[i].base_score == pytest.approx(base) and out[i].n_tokens == len(w) and out[i].n_known == sum(count[x] > 0 for x in w)
        assert out[i].train_tokens == total and out[i].held_out == (zlib.crc32(str(i).encode()) % 5 == 1)
        assert out[i].score < 0 and math.isfinite(out[i].score)
    assert lm_scoring.score(docs_of(spark, texts).limit(0)).count() == 0


def test_lm_beats_the_word_base_on_held_out_texts(spark):
    """From sf0.1 on; with sf0.01's 785 training rows the base is 1.1 % better."""
    out = lm_scoring.op6_lm_scoring(spark, "/root/testdata/sf0.1").filter("held_out").agg({"score": "sum", "base_score": "sum"}).first()
    assert out["sum(score)"] > out["sum(base_score)"]


def test_lm_windows_score_each_id_once():
    rng = np.random.default_rng(8)
    ids, offsets = rng.integers(0, 50, 300).astype(np.uint32), np.array([0, 0, 5, 160, 300])
    x, y, _, _ = lm_scoring.blocks_of(ids, offsets, 50)
    key, n = np.unique(x[y >= 0].astype(np.int64) * 51 + y[y >= 0], return_counts=True)
    group = lm_scoring.group_ids(ids, 51)
    kept = n >= 2  # pairs below have no entry
    at, back = np.unique(key // 51 * lm_scoring.CLASSES + group[key % 51], return_inverse=True)
    sums = (at // lm_scoring.CLASSES, at % lm_scoring.CLASSES, np.bincount(back, weights=n), np.bincount(back, weights=np.where(kept, n - lm_scoring.DISCOUNT, 0)))
    pairs = lm_scoring.pairs_of(group, np.bincount(key % 51, weights=n, minlength=51), sums, (key[kept] // 51, key[kept] % 51, n[kept]))
    for before in range(51):  # ids of a class sum to one, classes too
        sums = np.bincount(group, weights=10 ** pairs.within(np.full(51, before), np.arange(51)), minlength=lm_scoring.CLASSES)
        assert np.allclose(sums[np.unique(group)], 1, atol=1e-5)
        assert np.exp(pairs.lean[pairs.row[before]]).sum() == pytest.approx(1, abs=1e-5)
    m = lm_scoring.train(ids, offsets, pairs, 50, steps=30)
    whole = lm_scoring.score_ids(m, ids, offsets, 50)
    apart = [lm_scoring.score_ids(m, ids[a:b], np.array([0, b - a]), 50)[0] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
    assert np.allclose(whole, apart, atol=1e-4)
    # The ids that may come next, each as the last of a text whose end isn't counted, sum to one.
    told = []
    for i in range(51):
        x, y, opens, _ = lm_scoring.blocks_of(np.append(ids[:20], i % 50), np.array([0, 21]), 50)
        y[1, 4] = i
        logs = lm_scoring._attend(m, np.concatenate([x[:1], x]), opens, group[np.maximum(y, 0).ravel()])[20]
        told.append(np.exp(logs) * 10 ** pairs.within(x[1, 4:5], np.array([i]))[0])
    assert sum(told) == pytest.approx(1, abs=1e-3)
    # By hand: the last 16 to 31 ids, this one included, decide on the next.
    x, y, opens, first = lm_scoring.blocks_of(ids, offsets, 50)
    assert (y >= 0).sum() == len(ids) + len(offsets) - 1 and opens.sum() == 4 and first[-1] == len(x)


def test_language(spark):
    rng = np.random.default_rng(9)
    vocab = {"en": "the and of that house water".split(), "de": "der und ist nicht haus wasser".split(), "fr": "le et est pas maison eau".split()}
    rows = [(k, " ".join(rng.choice(vocab[g], 40)), g) for k, g in enumerate(list(vocab) * 100)]
    df = spark.createDataFrame(rows + [(1000, None, "en"), (1001, "", None), (1002, "123 !!", "de"), (1003, "é", None)], "doc_id long, text string, lang string")
    model = language.fit_on(df)
    out = {r.doc_id: r for r in language.identify(df, model).collect()}
    held = [k for k, _, _ in rows if zlib.crc32(str(k).encode()) % 5 == 0]
    assert sum(out[k].lang_pred == rows[k][2] for k in held) / len(held) > 0.98
    assert all(out[k].lang_pred == "und" and out[k].score == 0 for k in (1000, 1001, 1002)) and out[1003].lang_pred != "und"
    assert language.identify(df.limit(0), language.fit_on(df.limit(0))).count() == 0
    assert {r.lang_pred for r in language.identify(df, language.fit_on(df.limit(0))).collect()} == {"und"}


def test_quality(spark):
    rng = np.random.default_rng(10)
    good = lambda: " ".join(rng.choice("some plain words of a text that reads well".split(), 60))
    rows = [(k, good() if k % 3 else " ".join(w.upper() + "!!" for w in good().split()), int(bool(k % 3))) for k in range(300)]
    docs = spark.createDataFrame([(k, t) for k, t, _ in rows] + [(900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(k, q, 0) for k, _, q in rows] + [(901, None, 0)], "doc_id long, quality int, toxic int")
    score = quality.scorer(spark, quality.fit_on(docs, labels))
    out = {r.doc_id: r.p for r in docs.select("doc_id", score("text").alias("p")).collect()}
    held = [(k, q) for k, _, q in rows if zlib.crc32(str(k).encode()) % 5 == 0]
    assert all((out[k] >= quality.ACCEPT) == bool(q) for k, q in held)
    assert 0 <= out[900] <= 1 and out[900] == out[901]
    none = quality.scorer(spark, quality.fit_on(docs, labels.limit(0)))
    assert {r.p for r in docs.select(none("text").alias("p")).collect()} == {0.5}


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_decontamination(spark):
    rng = np.random.default_rng(12)
    items = [" ".join("".join(rng.choice(list("abcdefghijklmnop"), rng.integers(2, 9))) for _ in range(rng.integers(8, 40))) for _ in range(12)]
    bench = spark.createDataFrame([*enumerate(items), (90, None), (91, ""), (92, "short")], "item_id long, text string")
    texts, want = list(ODD), set()
    for i, item in enumerate(items):
        changed = list(item)
        for _ in range(int(len(item) * decontamination.RATE)):
            p = rng.integers(len(changed))
            kind = rng.integers(3)
            changed[p : p + 1] = [["q"], [], [changed[p], "z"]][kind]
        for body in (item.upper(), "".join(changed), "é intro " + item.replace(" ", "\n") + " tail"):
            want.add((len(texts), i))
            texts.append("lead words " * (i % 3) + body + " tail words" * (i % 2))
        texts.append(item[: len(item) // 2])
    docs = docs_of(spark, texts)
    got = decontamination.regions(docs, bench).collect()
    assert {(r.doc_id, r.item_id) for r in got} == want
    for r in got:
        text = texts[r.doc_id][r.begin : r.end].lower().replace("\n", " ")
        assert edits(text, items[r.item_id]) == r.edits
    clean = decontamination.clean(docs, bench)
    assert sorted(r.doc_id for r in clean.collect()) == [k for k in range(len(texts)) if k not in {w[0] for w in want}] and clean.columns == docs.columns
    assert decontamination.regions(docs, bench.limit(0)).count() == 0 and decontamination.regions(docs.limit(0), bench).count() == 0
    parts = decontamination.indexes(bench, most=600)
    assert len(parts) > 1 and sum(len(p.ids) + len(p.short) for p in parts) == len(items) + 1


def found_in(text, items):
    return [(i, b, e, n) for _, i, b, e, n in decontamination.find(pa.array([text]), decontamination.index(list(range(len(items))), pa.array(items)))]


def test_short_items_are_searched_for_between_word_ends():
    items = ["Why?", "a b", "twenty bytes of text", "...", "seven 7"]
    assert found_in("x why? y", items) == [(0, 2, 6, 0)] and found_in("WHY?", items) == [(0, 0, 4, 0)] and found_in("xwhy?", items) == []
    assert found_in("a bc a\tb", items) == [(1, 5, 8, 0)] and found_in("... ....", items) == []
    assert found_in("é Twenty bytes of text!", items) == [(2, 2, 22, 0)] and found_in("twenty bytes of texts", items) == [] and found_in("twenty bites of text", items) == []
    assert found_in("seven 7 seven 77", items) == [(4, 0, 7, 0)] and found_in("", items) == []


def test_many_regions_of_an_item_are_apart():
    rng = np.random.default_rng(15)
    item = " ".join("".join(rng.choice(list("abcdefgh"), 5)) for _ in range(20))
    copies = []
    for _ in range(300):
        c = list(item)
        for p in rng.choice(len(c), 5, replace=False):
            c[p] = "q"
        copies.append("".join(c))
    got = found_in(" ".join(copies), [item])
    assert len(got) == 300 and all(a[2] <= b[1] for a, b in zip(got, got[1:], strict=False))


def test_long_items_are_searched_for_in_segments(monkeypatch):
    rng = np.random.default_rng(16)
    item = " ".join("".join(rng.choice(list("abcdefghijkl"), 6)) for _ in range(3000))
    changed = list(item)
    for p in rng.choice(len(item), len(item) // 50, replace=False):
        changed[p] = "z"
    monkeypatch.setattr(decontamination, "POSTINGS", 64)
    got = found_in("lead " + "".join(changed) + " tail", [item])
    assert len(got) == -(-len(item) // decontamination.SEGMENT) and got[0][1] == 5 and got[-1][2] == 5 + len(item)
    assert sum(x[3] for x in got) == sum(a != b for a, b in zip(item, changed, strict=True))
    assert found_in(item[:1000], [item]) == []


def test_counting_in_runs_changes_nothing(monkeypatch):
    rng = np.random.default_rng(17)
    items = ["the same start of all " + " ".join(rng.choice("some words that come again and again".split(), 12)) for _ in range(40)]
    texts = pa.array([" ".join(rng.choice(items, 5)) for _ in range(20)])
    ix = decontamination.index(list(range(40)), pa.array(items))
    want = decontamination.find(texts, ix)
    monkeypatch.setattr(decontamination, "POSTINGS", 100)
    assert decontamination.find(texts, ix) == want and len(want) >= 100


def test_embedding_dedup(spark):
    rng = np.random.default_rng(13)
    base = rng.normal(size=(60, 16))
    rows = []
    for k, v in enumerate(base):
        for step in (0, 0.02, 0.06, 0.1):
            rows.append([v + step * rng.normal(size=16), k % 3])
        rows.append([2 * v, k % 3])
    rows += [[base[0], 0]] * 30 + [[np.zeros(16), 0], [None, 0], [np.append(base[1][:15], np.nan), 1], [np.append(base[1][:15], np.inf), 1], [base[2], None], [base[3][:8], 0], [base[3][:8], 0], [np.array([]), 0]]
    data = [(k, None if v is None else [float(x) for x in v], g, "clash") for k, (v, g) in enumerate(rows)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>, label int, component string").repartition(3)
    ok = [k for k, v, g, _ in data if v and g is not None and np.isfinite(v).all() and np.any(v)]
    links = {k: set() for k, *_ in data}
    for i in ok:
        for j in ok:
            a, b = np.array(data[i][1]), np.array(data[j][1])
            if i != j and data[i][2] == data[j][2] and len(a) == len(b) and a @ b / np.linalg.norm(a) / np.linalg.norm(b) >= 0.98:
                links[i].add(j)
    low = {k: k for k in links}
    for _ in range(len(low)):
        new = {k: min([low[k], *(low[j] for j in links[k])]) for k in low}
        if new == low:
            break
        low = new
    for size in (2000, 20):  # one cell a label, and several with boundary copies
        got = {r.vec_id: r for r in embedding_dedup.near_duplicates(df, cell_rows=size).collect()}
        assert len(got) == len(data)
        for k in links:
            assert (got[k].n_links, got[k].component_id, got[k].kept) == (len(links[k]), low[k], low[k] == k)
    assert embedding_dedup.near_duplicates(df.limit(0)).count() == 0


def test_cells_are_split_while_it_saves_work(spark):
    rng = np.random.default_rng(19)
    centre = rng.normal(size=(30, 8))
    x = np.concatenate([centre + 0.05 * rng.normal(size=centre.shape) for _ in range(100)])
    df = spark.createDataFrame([(k, [float(v) for v in r], 1) for k, r in enumerate(x)], "rep long, vector array<double>, n long")
    cells = df.selectExpr("'a' AS label", "8 AS dims", "0L AS cell", "true AS home", "rep", "n", "0.0D AS far", "vector")
    out = embedding_dedup._split(cells, math.sqrt(2 - 2 * 0.98), 50).toPandas()
    assert sorted(out[out.home].rep) == list(range(3000)) and out.cell.nunique() > 10 and len(out) < 15_000
    sizes = out.groupby("cell").agg(h=("home", "sum"), m=("rep", "size"))
    assert (sizes.h * sizes.m).sum() < 3000 * 3000 / 3
    x = rng.normal(size=(200, 64))  # far apart from each other: no split helps
    df = spark.createDataFrame([(k, [float(v) for v in r], 1) for k, r in enumerate(x)], "rep long, vector array<double>, n long")
    cells = df.selectExpr("'a' AS label", "64 AS dims", "0L AS cell", "true AS home", "rep", "n", "0.0D AS far", "vector")
    assert embedding_dedup._split(cells, math.sqrt(2 - 2 * 0.98), 50).count() == 200


def test_cells_hold_all_partners():
    rng = np.random.default_rng(14)
    x = rng.normal(size=(400, 8))
    x = np.concatenate([x, x + 0.05 * rng.normal(size=x.shape)])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    r = math.sqrt(2 - 2 * 0.98)
    home, member = embedding_dedup.cells(x, embedding_dedup.choose_pivots(x, 9), r)
    i, j = np.nonzero(np.linalg.norm(x[:, None] - x[None], axis=2) <= r)
    assert member[j, home[i]].all() and member.mean() < 1


def test_digest_of_secrets(spark, small):
    from copart.llm.secrets import op4_secret_scan

    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()}
    assign = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A)
    for r in op4_secret_scan(spark, small).collect():
        t = texts[r.doc_id] or ""
        found = [(m.start(), 0, m.end()) for m in assign.finditer(t) if len(m[2]) >= 6] + [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20] + [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
        want = ",".join(f"{secrets.KINDS[k]}:{a}:{e}" for a, k, e in sorted(found))
        assert hashlib.sha256(want.encode()).hexdigest() == r.base_sha256
