"""Small brute-force checks and edge cases of the corpus operators."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from graphshard.llm import ann, classlm, decontaminate, language, licenses, near, packing, quality, secrets, tokens, toxicity, windows
from graphshard.llm.common import shingle_set

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score string, rep string, key string"


def make(spark, texts, langs=None):
    rows = [(i, t, (langs or ["en"] * len(texts))[i], "s", len(t or ""), "clash", "clash", "clash") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


ODD = [None, "", "   ", "one", "Two words", "x " * 3000, "a" * 20000, "même été ß İ ΑΣ <|endoftext|>", "dup dup", "dup dup"]


def words_of(seed, n):
    r = random.Random(seed)
    return [f"w{r.randrange(5000)}" for _ in range(n)]


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    texts = ODD + [" ".join(words_of(i, 50 + 37 * i)) for i in range(60)]
    rows = [r.asDict() for r in packing.pack(make(spark, texts)).collect()]
    lib = Tokenizer.from_file(tokens.place(tokens.WORD_BPE))
    for i, t in enumerate(texts):
        ids = lib.encode(t or "", add_special_tokens=False).ids + [2]
        mine = sorted((r for r in rows if r["doc_id"] == i), key=lambda r: r["start"])
        assert sum(r["length"] for r in mine) == len(ids) == mine[0]["doc_tokens"]
        at = 0
        for r in mine:
            assert r["start"] == at
            raw = np.asarray(ids[at : at + r["length"]], "<u4").tobytes()
            assert zlib.crc32(raw) == r["ids_crc32"]
            at += r["length"]
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for pieces in by.values():
        at = 0
        for o, n in sorted(pieces):
            assert o == at
            at += n
        assert at <= 4096
    assert packing.pack(make(spark, texts).limit(0)).count() == 0


def brute_components(texts, width):
    sets = [set(shingle_set(t, width).tolist()) for t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(texts))]


def test_near_duplicates_against_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(near, "BLOCK", 4)
    r = random.Random(3)
    base = words_of(1, 120)
    texts = list(ODD)
    for _ in range(50):
        w = list(base)
        for _ in range(r.randrange(0, 9)):
            w[r.randrange(len(w))] = f"z{r.randrange(10**6)}"
        texts.append(" ".join(w))
    for s in range(20):
        texts += [" ".join(words_of(100 + s, 5 + s)), " ".join([*words_of(100 + s, 5 + s)[:-1], "other"])]
    got = {x["doc_id"]: x for x in near.near_duplicates(make(spark, texts), width=2).collect()}
    want = brute_components(texts, 2)
    assert [got[i]["component_id"] for i in range(len(texts))] == want
    assert [got[i]["kept"] for i in range(len(texts))] == [c == i for i, c in enumerate(want)]
    kept = sorted(x["doc_id"] for x in near.keep_one(make(spark, texts), width=2).collect())
    assert kept == sorted(set(want))
    assert near.near_duplicates(make(spark, texts).limit(0)).count() == 0


def test_containment_and_licenses(spark):
    items = [" ".join(words_of(50 + i, 6 + 9 * i)) for i in range(6)]
    hosts = [" ".join([*words_of(900 + i, 300), items[i], *words_of(950 + i, 200)]) for i in range(6)]
    bench = spark.createDataFrame([(i, t) for i, t in enumerate([*items, None, "", "too short"])], "item_id long, text string")
    docs = make(spark, [*ODD, *hosts])
    got = sorted((r["doc_id"], r["item_id"]) for r in decontaminate.contained_items(docs, bench).collect())
    assert got == [(len(ODD) + i, i) for i in range(6)]
    assert decontaminate.keep_uncontaminated(docs, bench).count() == len(ODD)
    names = sorted(licenses.TEMPLATES)
    docs = make(spark, [*ODD, *(" ".join(words_of(i, 60)) + " " + licenses.TEMPLATES[n] + " " + " ".join(words_of(i + 99, 60)) for i, n in enumerate(names))])
    got = {(r["doc_id"], r["license"]) for r in licenses.find_licenses(docs).collect()}
    assert {(len(ODD) + i, n) for i, n in enumerate(names)} <= got and min(d for d, _ in got) >= len(ODD)


def test_band_guarantee():
    for c in range(9):
        j = windows.least_jaccard(c, 0.8)
        b = windows.bands_needed(j, 1, 1e-6)
        assert (1 - j) ** b <= 1e-6 < (1 - j) ** (b - 1)


def test_secrets_against_plain_patterns(spark):
    key = "AKIA" + "A1" * 8
    texts = [*ODD, f'x password: "abc" TOKEN = "q9W8e7R6t5" {key} {"0f" * 13}', 'api_key=deadbeefdeadbeefdeadbeef00 secret="short"', 'base = "Zx9Kq2Lm"\nclient_secret = base + "77Rt5Yp0"\ncolour = "blue"', 'é password=hunter22 ſecret=abcdefgh']
    for r in secrets.scan(make(spark, texts)).collect():
        t = texts[r["doc_id"]] or ""
        found = [(m.start(), 0, m.end()) for m in re.finditer(r"""(?ai)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t) if len(m[2]) >= 6]
        found += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
        found += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 24]
        text = ",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in sorted(found))
        assert r["base_sha256"] == hashlib.sha256(text.encode()).hexdigest()
        assert set(filter(None, text.split(","))) <= set(r["spans"].split(","))
    lexed = secrets.lexed_spans(texts[len(ODD) + 2])
    assert [texts[len(ODD) + 2][a:b] for a, _, b in lexed] == ["Zx9Kq2Lm", "77Rt5Yp0"]
    assert "hunter22" not in secrets.redacted(texts[-1]) and secrets.redacted("plain text") == "plain text"
    assert [r["n_chars"] for r in secrets.redact(make(spark, texts)).collect() if r["text"] is not None] == [len(r["text"]) for r in secrets.redact(make(spark, texts)).collect() if r["text"] is not None]


def test_class_model_against_counts(spark, tmp_path):
    texts = [*ODD[:5], *(" ".join(words_of(i, 40)) for i in range(40))]
    docs = make(spark, texts)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    got = {r["doc_id"]: r for r in classlm.op7_class_lm(spark, str(tmp_path)).collect()}
    from collections import Counter

    train = [i for i in range(len(texts)) if zlib.crc32(str(i).encode()) % 5 != 1]
    c = Counter(w for i in train for w in [*(texts[i] or "").lower().split(), None])
    n, v = sum(c.values()), len(c)
    for i, t in enumerate(texts):
        ws = [*(t or "").lower().split(), None]
        base = sum(np.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws)
        assert got[i]["n_tokens"] == len(ws) and got[i]["n_known"] == sum(c[w] > 0 for w in ws)
        assert got[i]["train_tokens"] == n and got[i]["base_score"] == pytest.approx(base)
        assert got[i]["held_out"] == (i not in train) and np.isfinite(got[i]["score"])


def test_exchange_ends_where_no_single_move_helps():
    r = np.random.default_rng(0)
    of = np.arange(24) % 4
    pairs = np.array([[r.poisson(20 if (of[j] - of[i]) % 4 == 1 else 1) for j in range(24)] for i in range(24)], float)

    def likelihood(c):
        one = np.eye(6)[c]
        f = lambda x: float((x * np.log(np.maximum(x, 1e-300))).sum())
        big = one.T @ pairs @ one
        return f(big) - f(big.sum(1)) - f(big.sum(0))

    got = classlm.exchange(pairs, 6)
    top = likelihood(got)
    assert got[0] == 0 and 0 not in got[1:]
    for i in range(1, 24):
        for c in range(1, 6):
            other = got.copy()
            other[i] = c
            assert likelihood(other) <= top + 1e-6


def test_language_toxicity_quality_on_odd_texts(spark, tmp_path):
    en, de = "the cat and the dog with a house", "der hund und die katze mit dem haus"
    texts = [*ODD, "123 456", *([en, de] * 30)]
    langs = ["en"] * (len(ODD) + 1) + ["en", "de"] * 30
    docs = make(spark, texts, langs)
    got = {r["doc_id"]: r for r in language.identify(docs, language.train(docs)).collect()}
    assert got[0]["lang_pred"] == got[1]["lang_pred"] == got[len(ODD)]["lang_pred"] == "und"
    assert got[len(ODD) + 1]["lang_pred"] == "en" and got[len(ODD) + 2]["lang_pred"] == "de"
    labels = spark.createDataFrame([(i, 1, int(i % 2)) for i in range(len(texts))], "doc_id long, quality int, toxic int")
    assert toxicity.score(docs, toxicity.train(docs, labels)).count() == len(texts)
    assert toxicity.score(docs, toxicity.train(docs, labels.limit(0))).where("predicted = 1").count() == 0
    assert quality.classify(docs, *quality.train(docs)).count() == len(texts)
    assert quality.classify(docs.limit(0), *quality.train(docs.limit(0))).count() == 0


def test_segments_against_all_spans():
    r = np.random.default_rng(1)
    for _ in range(50):
        w = r.normal(-0.2, 1, 30)
        segs = toxicity.segments(w)
        total = np.concatenate(([0], np.cumsum(w)))
        best = max(total[b] - total[a] for a in range(30) for b in range(a + 1, 31))
        assert not segs and best <= 0 or max(s for s, _, _ in segs) == pytest.approx(best)
        assert all(x[2] <= y[1] for x, y in zip(sorted(segs, key=lambda s: s[1]), sorted(segs, key=lambda s: s[1])[1:], strict=False))


def test_nearest_recall_and_odd_vectors(spark):
    r = np.random.default_rng(2)
    x = r.normal(size=(600, 16))
    rows = [(i, v.tolist(), "c") for i, v in enumerate(x)] + [(9000, None, "c"), (9020, [0.0] * 16, "c"), (9040, [float("nan")] * 16, "c"), (9060, [None] * 16, "c"), (9080, [1.0], "c")]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>, score string")
    got = ann.nearest(v, v.where("vec_id % 20 = 0")).collect()
    mine = {}
    for g in got:
        mine.setdefault(g["query_id"], []).append((g["rank"], g["vec_id"], g["score"]))
    assert set(mine) == {i for i in range(0, 600, 20)}
    hits = 0
    for q, found in mine.items():
        s = x @ x[q]
        s[q] = -np.inf
        want = set(np.argsort(-s)[:20].tolist())
        hits += len(want & {f[1] for f in found})
        assert [f[2] for f in sorted(found)] == sorted((f[2] for f in found), reverse=True) and len(found) == 20
    assert hits / (20 * len(mine)) >= 0.9
