"""Operators that SQL cannot express, against plain versions; empty tables; ids that repeat with other texts; very long texts."""

import math
import random
import re
import time
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from graphshard.llm import ann, classlm, common, decontaminate, language, licenses, near, packing, quality, secrets, toxicity
from graphshard.llm.sql import LEAKS

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None), (2, ""), (3, "  \n "), (None, "no id here at all"), (4, "same"), (4, "same"), (4, "another text"), (5, "x" * 3000), (6, "日本語 のテキスト"), (7, "\u0000 ퟿ 😀 ½")]


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS)


def vocabulary(seed, n=400):
    r = random.Random(seed)
    return ["".join(r.choice("abcdefghijklmnop") for _ in range(r.randrange(2, 9))) for _ in range(n)]


def texts(seed, n, size=60):
    r, ws = random.Random(seed), vocabulary(seed)
    return [" ".join(r.choices(ws, k=r.randrange(5, size))) for _ in range(n)]


def shingles(text):
    ws = [w for w in re.split(r"[\W_]+", (text or "").lower()) if w]
    return {tuple(ws[i : i + 5]) for i in range(len(ws) - 4)}


def test_licenses_equal_all_pairs(spark):
    r, found = random.Random(3), []
    names = sorted(licenses.TEMPLATES)
    for i, t in enumerate(texts(3, 60)):
        ws = licenses.TEMPLATES[r.choice(names)].split()
        a = r.randrange(len(ws))
        for _ in range(r.randrange(4)):
            ws[r.randrange(len(ws))] = "changed"
        cut = ws[: max(6, a)] if i % 3 else ws
        half = len(cut) // 2
        middle = t.split()[:15] if i % 4 == 0 else []
        found.append((i, " ".join([t, *cut[:half], *middle, *cut[half:], t])))
    got = {(x["doc_id"], x["license"]): x["shared"] for x in licenses.find_licenses(docs(spark, found)).collect()}
    want = {}
    for i, t in found:
        for name, own in licenses.TEMPLATES.items():
            both, all_ = len(shingles(t) & shingles(own)), len(shingles(own))
            if all_ and 100 * both >= 80 * all_:
                want[i, name] = both
    assert got == want and len(want) > 10


def test_segments_are_the_maximal_ones_in_linear_time():
    def plain(w, a, z):
        """The best-scoring span, the first and shortest of equals, then the same left and right of it."""
        best = None
        for i in range(a, z):
            total = 0.0
            for j in range(i, z):
                total += w[j]
                if total > 0 and (best is None or total > best[0] + 1e-12):
                    best = (total, i, j + 1)
        return [] if best is None else [*plain(w, a, best[1]), best, *plain(w, best[2], z)]

    rng = np.random.default_rng(5)
    for _ in range(200):
        w = rng.normal(size=rng.integers(0, 16))
        assert [(round(s, 9), a, z) for s, a, z in toxicity.segments(w)] == [(round(s, 9), a, z) for s, a, z in plain(w, 0, len(w))]
    for w in (rng.normal(size=1_000_000) - 0.3, np.tile([0.1, -1.0], 500_000), np.tile([1.0, -0.1], 500_000)):
        began = time.process_time()
        toxicity.segments(w)
        assert time.process_time() - began < 5


def test_toxicity_is_learned_and_scored_as_by_hand(spark):
    r, rows, marks = random.Random(9), [], []
    for i, t in enumerate(texts(9, 500)):
        bad = i % 5 == 0
        rows.append((i, t + " " + " ".join(r.choices(["vilest", "filthy", "wretch"], k=3)) if bad else t))
        marks.append((i, 1, int(bad)))
    marks += [(3, 1, 1), (3, 1, 0)]  # marked both ways: not learned from
    d, labels = docs(spark, rows), spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    model = toxicity.train(d, labels)
    got = {x["doc_id"]: x for x in toxicity.score(d, model).collect()}
    for i, t in rows:
        w = model.weigh(t)
        segs = toxicity.segments(w)
        assert got[i]["score"] == pytest.approx(model.score(toxicity.features(segs, len(w), model.law)))
    right = sum(got[i]["predicted"] == int(i % 5 == 0) for i, _ in rows if got[i]["held_out"])
    assert right >= 0.97 * sum(x["held_out"] for x in got.values())
    kept = {x["doc_id"] for x in toxicity.keep_clean(d, model).collect()}
    assert kept == {i for i, _ in rows if not got[i]["predicted"]}
    words = Counter(w for i, t in rows for w in set(t.split()))
    hashes = set(model.words.words.hashes.tolist())
    learned = {x["doc_id"] for x in toxicity._sample(d, labels, 6000).select("doc_id").collect()}
    assert 3 not in learned and all(common.hashes_of([w.encode()])[0] in hashes for i, t in rows if i in learned for w in t.split()) and words


def test_language_equals_a_plain_word_first_scorer(spark):
    own = {"xa": vocabulary(1, 150), "yb": [w[::-1] + "q" for w in vocabulary(2, 150)]}
    r, rows = random.Random(4), []
    for i in range(120):
        lang = "xa" if i % 3 else "yb"
        rows.append((i, " ".join(r.choices(own[lang], k=30)), lang, "s", 0))
    d = spark.createDataFrame(rows, DOCS)
    learned = [x for x in d.where(common.remainder("doc_id") != 0).collect()]
    words, grams = {x: Counter() for x in own}, {x: Counter() for x in own}
    for x in learned:
        words[x["lang"]].update(x["text"].split())
    kept = {w for w in set(words["xa"]) | set(words["yb"]) if words["xa"][w] + words["yb"][w] >= language.LEAST}
    for lang, c in words.items():
        # Counts of a partition are capped word by word before they are added up; one partition holds all here.
        for w, n in c.items():
            for k in range(1, 5):
                for g in language.grams(w, k):
                    grams[lang][g] += min(n, 3)

    def chances(table, keys):
        all_ = set(keys)
        mass = {x: sum(table[x][w] for w in all_) + language.SMOOTH * len(all_) for x in own}
        return {w: np.array([math.log((table[x][w] + language.SMOOTH) / mass[x]) for x in sorted(own)]) for w in all_}

    model = language.train(d.coalesce(1))
    word_p, gram_p = chances(words, kept), chances(grams, set(grams["xa"]) | set(grams["yb"]))
    for text in ["unseen wordz", own["xa"][0] + " " + own["yb"][1], "zzzz", own["yb"][3][:4]]:
        total, n = np.zeros(2), 0
        for w in text.split():
            p = word_p.get(w)
            for k in range(4, 0, -1):
                if p is None and (hit := [gram_p[g] for g in language.grams(w, k) if g in gram_p]):
                    p = np.mean(hit, axis=0)
            if p is not None:
                total, n = total + p, n + 1
        s = total / math.sqrt(max(n, 1))
        want = np.exp(s - s.max()) / np.exp(s - s.max()).sum() if n else model.share  # no known n-gram: the commonest language
        lang, score = model.predict([text])[0]
        assert lang == sorted(own)[int(want.argmax())] and score == pytest.approx(float(want.max()))
        common.release()


def test_letters_are_never_undetermined(spark):
    rows = [(i, "plain english words here", "en" if i % 4 else "de", "s", 0) for i in range(40)]
    d = spark.createDataFrame([*rows, (100, "日本語のテキスト", None, "s", 0), (101, "Привет", None, "s", 0), (102, "123 --", None, "s", 0), (103, None, None, "s", 0)], DOCS)
    got = {x["doc_id"]: x for x in language.identify(d, language.train(d)).collect()}
    assert got[100]["lang_pred"] == got[101]["lang_pred"] == "en" and 0 < got[100]["score"] <= 1
    assert (got[102]["lang_pred"], got[103]["lang_pred"], got[103]["score"]) == ("und", "und", 0.0)


def test_quality_equals_its_parts(spark):
    d = docs(spark, [*enumerate(texts(8, 80)), *((100 + i, t) for i, (_, t) in enumerate(ODD))])
    model, weights = quality.train(d)
    for x in quality.classify(d, model, weights).join(d.select("doc_id", "text"), "doc_id").collect():
        ids, v = quality.features(x["text"])
        assert x["votes"] == "".join(map(str, quality.votes(x["text"])))
        assert x["score"] == pytest.approx(1 / (1 + math.exp(-(float(weights[ids] @ v) + weights[-1])))) and x["predicted"] == int(x["score"] >= 0.5)
        assert x["posterior"] == pytest.approx(model.posterior(np.array([quality.votes(x["text"])]))[0])


def test_contained_items_by_both_plans_and_sql(spark):
    r, items, rows = random.Random(6), [], []
    for i, t in enumerate(texts(6, 40, 90)):
        items.append((i, t))
    items += [(90, "who is it"), (91, "word"), (92, None), (93, ""), (91, "again word")]
    for i, t in enumerate(texts(7, 60, 200)):
        ws = items[i % 40][1].split()
        for _ in range(r.randrange(3)):
            ws[r.randrange(len(ws))] = "other"
        rows.append((i, f"{t} {' '.join(ws)} {t} {'Who is it?' if i % 9 == 0 else ''}"))
    rows.append((60, "word"))
    d, b = docs(spark, rows), spark.createDataFrame(items, "item_id long, text string")
    got = [sorted(map(tuple, decontaminate.contained_items(d, b, most=most).collect())) for most in (decontaminate.HELD, 0)]
    con = duckdb.connect()
    con.register("documents", d.toPandas())
    con.register("benchmark", b.toPandas())
    assert got[0] == got[1] == sorted(con.execute(LEAKS).fetchall()) and len(got[0]) > 20
    clean = [{x["doc_id"] for x in decontaminate.keep_uncontaminated(d, b, most=most).collect()} for most in (decontaminate.HELD, 0)]
    assert clean[0] == clean[1] == {i for i, _ in rows} - {x[0] for x in got[0]}


def test_rows_with_one_id_and_other_texts(spark):
    a, b = " ".join(vocabulary(1, 30)), " ".join(vocabulary(2, 30))
    rows = [(5, a), (5, b), (3, a), (9, b), (9, b), (None, a), (8, a + " more"), (2, "")]
    found = sorted(map(tuple, near.near_duplicates(docs(spark, rows), 2).select("doc_id", "component_id", "kept").collect()), key=str)
    assert found == sorted([(5, 3, False), (5, 5, True), (3, 3, True), (9, 5, False), (9, 5, False), (None, None, True), (8, 3, False), (2, 2, True)], key=str)
    kept = sorted(((x["doc_id"], x["text"]) for x in near.keep_one(docs(spark, rows), 2).collect()), key=str)
    assert kept == sorted([(3, a), (5, b), (None, a), (2, "")], key=str)


def test_nearest_ties_go_to_the_smaller_id(spark):
    v = spark.createDataFrame([(i, [1.0, float(i % 2)]) for i in range(40)], "vec_id long, embedding array<double>")
    got = ann.nearest(v, v.where("vec_id = 20"), 5).orderBy("rank").collect()
    assert [x["vec_id"] for x in got] == [0, 1, 2, 3, 4] and {x["score"] for x in got} == {1.0}


def test_parallel_exchange_never_lowers_the_likelihood(spark, monkeypatch):
    seen = []
    true = classlm.likelihood
    monkeypatch.setattr(classlm, "likelihood", lambda big: seen.append(true(big)) or seen[-1])
    d = docs(spark, list(enumerate(texts(5, 200))))
    vocab = classlm.count_words(d)
    total = vocab.agg(F.sum("n")).first()[0]
    items, counts = classlm.frequent(vocab, total)
    pairs = classlm.count_pairs(d, items)
    of, big = classlm.cluster(pairs, items, counts, 4)
    assert pairs.agg(F.sum("n")).first()[0] == total and true(big) >= seen[0] and (of[1:] > 0).all() and of[0] == 0
    assert np.array_equal(big, classlm.grid(pairs, items, of, classlm.CLASSES))


def test_class_model_gives_chances(spark):
    d = docs(spark, list(enumerate(texts(2, 150))))
    vocab = classlm.durable(classlm.count_words(d), "vocab")
    m = classlm.train(vocab, d)
    assert (10.0**m.step).sum(1) == pytest.approx(np.ones(classlm.CLASSES))
    ws = [w["word"] for w in vocab.select("word").collect()]
    n = {bytes(x["word"]): x["n"] for x in vocab.collect()}
    at = m.of[m.items.look_up(list(map(bytes, ws)))]
    for c in set(at.tolist()):
        mass = sum(n[bytes(w)] + 0.5 for w, x in zip(ws, at.tolist()) if x == c) + 0.5  # with one word never seen
        assert mass == pytest.approx(10.0 ** m.mass[c])


@pytest.mark.parametrize("rows", [[], ODD])
def test_every_operator_on_empty_and_odd_tables(spark, rows):
    d = docs(spark, rows)
    labels = spark.createDataFrame([(i, 1, 0) for i, _ in rows if i], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([(1, t) for _, t in rows], "item_id long, text string")
    n = len(rows)
    assert licenses.find_licenses(d).count() == 0
    assert packing.pack(d).count() == n
    assert toxicity.score(d, toxicity.train(d, labels)).count() == n and toxicity.keep_clean(d, toxicity.train(d, labels)).count() == n
    assert decontaminate.contained_items(d, items.limit(0)).count() == 0 and decontaminate.keep_uncontaminated(d, items.limit(0)).count() == n
    assert (decontaminate.contained_items(d, items).count() > 0) == bool(n)
    assert near.near_duplicates(d).count() == n
    assert secrets.scan(d).count() == secrets.redact(d).count() == n
    vocab = classlm.count_words(d)
    assert classlm.score(d, classlm.train(vocab, d), vocab, F.lit(True)).count() == n
    assert language.identify(d, language.train(d)).count() == n
    assert quality.classify(d, *quality.train(d)).count() == n
    v = spark.createDataFrame([(i, None) for i, _ in rows], "vec_id long, embedding array<double>")
    assert ann.nearest(v, v).count() == 0


def test_a_very_long_text(spark):
    text = " ".join(random.Random(1).choices(vocabulary(1), k=400_000))
    d = docs(spark, [(1, text), (2, text + " end"), (3, "short one")])
    assert {x["doc_id"]: x["component_id"] for x in near.near_duplicates(d).collect()} == {1: 1, 2: 1, 3: 3}
    assert toxicity.score(d, toxicity.train(d, spark.createDataFrame([(1, 1, 0), (3, 1, 1)], "doc_id long, quality int, toxic int"))).count() == 3
    assert language.identify(d, language.train(d)).count() == 3
    assert packing.pack(d).agg(F.sum("length")).first()[0] > 800_000


def test_workers_give_their_caches_back():
    common.word_hashes([b"a", b"b"])
    assert common._HASHES
    common.release()
    assert not any(common._CACHES)


def test_a_shared_folder_is_demanded_off_local_mode():
    class Context:
        master = "spark://somewhere:7077"

    class Session:
        conf = {}
        sparkContext = Context()

    with pytest.raises(ValueError, match="checkpoint"):
        common.shared_dir(Session())
