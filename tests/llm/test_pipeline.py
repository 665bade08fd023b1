"""The pipeline from end to end, each stage against a plain version of its decision."""

import random

from pyspark.sql import functions as F

import corpus_pipeline
from graphshard.llm import secrets, toxicity
from graphshard.llm.common import shingle_set
from graphshard.llm.decontaminate import item_shingles, text_words


def test_every_stage(spark, tmp_path):
    r = random.Random(12)
    ws = ["".join(r.choice("abcdefghijkl") for _ in range(r.randrange(3, 8))) for _ in range(600)]
    text = lambda n: " ".join(r.choices(ws, k=n))
    items = [(i, text(30)) for i in range(5)]
    rows, marks = [], []
    for i in range(260):
        t = text(r.randrange(20, 120))
        if i % 13 == 5:
            t += " vilest filthy wretch vilest"
        marks.append((i, 1, int(i % 13 == 5)))
        if i % 17 == 1:
            t += " " + items[i % 5][1]
        if i % 11 == 2:
            t += ' password = "hunter2secret99"'
        rows.append((i, t))
    rows += [(300 + j, rows[7 * j][1]) for j in range(6)] + [(320, rows[3][1] + " extra"), (400, None), (401, ""), (3, "an id again with quite another text")]
    make = lambda rows, schema, name: spark.createDataFrame(rows, schema).write.parquet(str(tmp_path / f"{name}.parquet"))
    make([(i, t, "en", "s", len(t or ""), "kept") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, h string", "documents")
    make(marks, "doc_id long, quality int, toxic int", "labels")
    make(items, "item_id long, text string", "benchmark")
    sf = str(tmp_path)
    now = spark.read.parquet(f"{sf}/documents.parquet")
    columns = now.columns
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        out = stage(spark, now, sf)
        out.write.parquet(str(tmp_path / f"out-{k}"))
        new = spark.read.parquet(str(tmp_path / f"out-{k}"))
        before, after = [(x["doc_id"], x["text"]) for x in now.collect()], [(x["doc_id"], x["text"]) for x in new.collect()]
        assert sorted(new.columns) == sorted(columns)
        if name == "toxicity":
            model = toxicity.train(now, spark.read.parquet(f"{sf}/labels.parquet"))
            want = [x for x in before if model.score(toxicity.features(toxicity.segments(model.weigh(x[1])), len(model.weigh(x[1])), model.law)) < 0.5]
            assert not any("vilest" in (t or "") for _, t in after) and len(after) > 230
        elif name == "near_dedup":
            sets = [set(shingle_set(t, 5).tolist()) for _, t in before]
            root = list(range(len(before)))

            def find(i):
                while root[i] != i:
                    i = root[i]
                return i

            for i in range(len(before)):
                for j in range(i):
                    if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                        root[find(i)] = find(j)
            groups = {}
            for i, x in enumerate(before):
                groups.setdefault(find(i), []).append(x)
            want = [min(g, key=lambda x: x[0]) for g in groups.values()]
        elif name == "decontamination":
            own = [item_shingles(text_words(t)) for _, t in items]

            def dirty(t):
                have = set(item_shingles(text_words(t))[1].tolist()) if t else set()
                return any(100 * len(have & set(u.tolist())) >= 80 * len(u) for _, u in own)

            want = [x for x in before if not dirty(x[1])]
            assert len(want) < len(before)
        else:
            want = [(i, t if t is None else secrets.redacted(t)) for i, t in before]
            assert not any("hunter2secret99" in (t or "") for _, t in after) and all(x["n_chars"] == len(x["text"]) for x in new.collect() if x["text"] is not None)
        assert sorted(after, key=str) == sorted(want, key=str), name
        now = new
    packed = corpus_pipeline.STAGES[-1][1](spark, now, sf)
    assert packed.select("doc_id").distinct().count() == now.select("doc_id").distinct().count()
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).agg(F.max("n")).first()[0] <= 4096
    whole = corpus_pipeline.run(spark, sf).groupBy("doc_id").agg(F.sum("length").alias("n"))
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, packed.groupBy("doc_id").agg(F.sum("length").alias("n")).collect()))
