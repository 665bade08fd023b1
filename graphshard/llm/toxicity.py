"""Toxic passages as maximum-scoring segments.

Each token has a log-odds weight: how much likelier it is in toxic than in other labelled text. Both rates have
Dirichlet priors of ``alpha`` pseudo-counts, divided between the classes as the word's spelling stem (its first
``STEM`` letters) is, which in turn starts from no difference; so an unseen word falls back on its stem, an unseen
stem on nothing. With a drift taken off every token, random text scores below zero and the maximal segments of a text - found in one linear
scan - are its suspicious passages. The best segment of clean text of n tokens follows an extreme-value law; its
parameters, fitted on the labelled clean texts, turn a segment's score into its chance in clean text. A text's score
joins the chances of its significant segments, calibrated on the labelled rows. Prior and drift are those of ``PRIORS`` and ``DRIFTS`` that explain
best the labels of the half of the sample whose words the weights have not seen.

Learning uses at most ``max_docs`` labelled rows per label (the least hashes of their ids), every word of them; everything else covers all rows.
Null and empty texts get the score of a text without segments. Labels other than 0 or 1, and ids labelled both ways, are not learned from. Without rows
of both labels every score is 0. Repeated rows are scored once each. Work and memory grow in proportion to a text's length.
"""

from __future__ import annotations

import math
from collections import Counter
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm.common import CACHE_WORDS, Batches, HashIndex, drop_durable, durable, freed, hashes_of, remainder, remembered, table

RESULT = "doc_id long, held_out boolean, score double, predicted int, n_segments int, best_start int, best_end int, best_score double, p_value double"
MAX_DOCS, STEM, CUT = 6_000, 4, 0.01
PRIORS, DRIFTS = (4.0, 16.0, 64.0), (1.0, 2.0, 3.0)
_STRIP = b".,;:!?\"'()[]{}*%&$#@-_/\\<>|~`^+="


def tokens(text: str | None) -> list[bytes]:
    return text.lower().encode("utf-8", "surrogatepass").split() if text else []


def stem(bare: bytes) -> bytes:
    return bare.decode("utf-8", "ignore")[:STEM].encode()


class Words:
    """Tokens of a text as rows of the vocabulary: words first, then stems, then one row for what is neither."""

    #: token -> row, for one vocabulary at a time; a worker keeps it while its partition lasts.
    _ROWS: dict[tuple, dict[bytes, int]] = remembered({})

    def __init__(self, words: np.ndarray, stems: np.ndarray):
        self.words, self.stems, self.other = HashIndex(words), HashIndex(stems), len(words) + len(stems)

    def _look_up(self, found: list[bytes]) -> list[int]:
        bare = [t.strip(_STRIP) for t in found]
        row = self.words.find(hashes_of(bare))
        new = np.flatnonzero(row < 0)
        by_stem = self.stems.find(hashes_of(stem(bare[i]) for i in new))
        row[new] = np.where(by_stem < 0, self.other, by_stem + len(self.words.hashes))
        return row.tolist()

    def rows(self, text: str | None) -> np.ndarray:
        found = tokens(text)
        have = self._ROWS.setdefault((id(self),), {})
        try:
            return np.fromiter(map(have.__getitem__, found), np.int64, len(found))
        except KeyError:
            new = list(set(found).difference(have))
        if len(have) + len(new) > CACHE_WORDS:
            have.clear()
            new = list(set(found))
        have.update(zip(new, self._look_up(new), strict=True))
        return np.fromiter(map(have.__getitem__, found), np.int64, len(found))


def log_odds(clean: np.ndarray, toxic: np.ndarray, stem_of: np.ndarray, stems: int, alpha: float) -> np.ndarray:
    """Weights of words, of stems, and of anything else (0), from token counts of both labels; ``stem_of``: the stem of each word."""
    nt, nc = max(1.0, toxic.sum()), max(1.0, clean.sum())
    t, c = np.bincount(stem_of, toxic, stems), np.bincount(stem_of, clean, stems)
    even = alpha / (nt + nc)
    share = ((t / nt + even) / (t / nt + c / nc + 2 * even))[stem_of]
    a = share * nt / (share * nt + (1 - share) * nc)
    word = np.log((toxic + alpha * a) / nt) - np.log((clean + alpha * (1 - a)) / nc)
    by_stem = np.log((t + even * nt) / nt) - np.log((c + even * nc) / nc)
    return np.concatenate([word, by_stem, [0.0]]).astype(np.float32)


def segments(w: np.ndarray) -> list[tuple[float, int, int]]:
    """All maximal-scoring segments (score, start, end) of a row of weights, in one scan.

    Runs between positive weights count as one step. Each kept segment links to the nearest earlier one with a lower left total, so that a
    search skips all others; what a search passes is never passed again, and the scan is linear.
    """
    up = np.flatnonzero(w > 0)
    if not len(up):
        return []
    total = np.concatenate(([0.0], np.cumsum(w, dtype=np.float64)))
    lows, highs = total[up].tolist(), total[up + 1].tolist()
    # Of each kept segment: total before it, total after it, first and last position, and its link.
    left: list[float] = []
    right: list[float] = []
    first: list[int] = []
    last: list[int] = []
    link: list[int] = []
    for i, lo, hi in zip(up.tolist(), lows, highs, strict=True):
        a, j = i, len(left) - 1
        while j >= 0 and left[j] >= lo:
            j = link[j]
        while j >= 0 and right[j] < hi:
            lo, a, before = left[j], first[j], link[j]
            del left[j:], right[j:], first[j:], last[j:], link[j:]
            j = before
        left.append(lo)
        right.append(hi)
        first.append(a)
        last.append(i)
        link.append(j)
    return [(r - lo, a, b + 1) for lo, r, a, b in zip(left, right, first, last, strict=True)]


class Law:
    """The extreme-value law of the best segment in clean text: P(best >= x) = 1 - exp(-k n exp(-rate x))."""

    def __init__(self, rate: float, k: float):
        self.rate, self.k = rate, k

    @classmethod
    def fit(cls, best: np.ndarray, n: np.ndarray) -> Law:
        have = best > 0
        if have.sum() < 20:
            return cls(1.0, 0.1)
        x, ln = best[have], np.log(np.maximum(n[have], 1))
        rate = math.pi / math.sqrt(6) / max(float(x.std()), 1e-3)
        for _ in range(20):
            rate = math.pi / math.sqrt(6) / max(float((x - ln / rate).std()), 1e-3)
            rate = min(max(rate, 0.2), 20.0)
        k = math.exp(min(50.0, rate * float((x - ln / rate).mean()) - 0.5772156649))
        return cls(rate, max(k * have.mean(), 1e-9))

    def surprise(self, x: np.ndarray, n: int) -> np.ndarray:
        """-log10 of the chance of a best segment of x or more in clean text of n tokens."""
        e = self.k * max(n, 1) * np.exp(-np.minimum(self.rate * x, 700.0))
        return -np.log10(np.maximum(-np.expm1(-e), 1e-300))


def features(segs: list[tuple[float, int, int]], n: int, law: Law) -> tuple[float, float, int, float]:
    """Surprise of the best segment, summed surprise of the significant ones, their number, and the best score."""
    if not segs:
        return 0.0, 0.0, 0, 0.0
    x = np.array([s[0] for s in segs])
    s = law.surprise(x, n)
    strong = s[s >= -math.log10(CUT)]
    return float(s.max()), float(strong.sum()), len(strong), float(x.max())


def _row(f: tuple[float, float, int, float]) -> np.ndarray:
    return np.array([1.0, math.log1p(f[0]), math.log1p(f[1]), math.log1p(f[3])])


def _chances(x: np.ndarray, b: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x @ b, -40, 40)))


def calibrate(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Ridge logistic weights by Newton steps; ``weight`` gives each label its share among all labelled rows."""
    b = np.zeros(x.shape[1])
    for _ in range(50):
        p = _chances(x, b)
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + 0.01 * np.eye(len(b))
        step = np.linalg.solve(h, x.T @ (weight * (y - p)) - 0.01 * b)
        b = b + np.clip(step, -3, 3)
        if np.abs(step).max() < 1e-8:
            break
    return b


def _sample(docs: DataFrame, labels: DataFrame, max_docs: int) -> DataFrame:
    """(doc_id, text, toxic, fold) of at most max_docs training rows a label."""
    key = F.xxhash64(F.col("doc_id"))
    rows = labels.where(remainder("doc_id") != 0).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    rows = rows.where("doc_id is not null and toxic in (0, 1)").groupBy("doc_id").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("most")).where("toxic = most").drop("most")
    some = rows.where("toxic = 1").orderBy(key, "doc_id").limit(max_docs).unionByName(rows.where("toxic = 0").orderBy(key, "doc_id").limit(max_docs))
    some = some.withColumn("fold", F.pmod(key, F.lit(2)).cast("int"))  # at most 2 * max_docs narrow rows, so a broadcast is bounded
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(some), "doc_id")


class Model:
    def __init__(self, words: Words, weights: np.ndarray, drift: float):
        self.words, self.weights, self.drift = words, weights, drift
        self.law, self.beta = Law(1.0, 0.1), np.array([-30.0, 0.0, 0.0, 0.0])

    def weigh(self, text: str | None) -> np.ndarray:
        return self.weights[self.words.rows(text)] - np.float32(self.drift)

    def score(self, f: tuple[float, float, int, float]) -> float:
        return float(_chances(_row(f), self.beta))


def _counted(c: Counter) -> pa.RecordBatch:
    ks = list(c)
    columns = [hashes_of(k[0] for k in ks).view(np.int64), hashes_of(stem(k[0]) for k in ks).view(np.int64), np.array([k[1] for k in ks], np.int32), np.array([k[2] for k in ks], np.int32), np.fromiter(c.values(), np.int64, len(ks))]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["word", "stem", "toxic", "fold", "n"])


def _count(batches: Batches) -> Batches:
    """Token counts by label and fold, words and stems as hashes."""
    c: Counter = Counter()
    for b in batches:
        for text, toxic, fold in zip(b.column("text"), b.column("toxic").to_pylist(), b.column("fold").to_pylist(), strict=True):
            for t, n in Counter(tokens(text.as_py())).items():
                if bare := t.strip(_STRIP):
                    c[bare, toxic, fold] += n
            if len(c) > CACHE_WORDS:
                yield _counted(c)
                c.clear()
    yield _counted(c)


def _judged(sample: DataFrame, words: Words, weights: dict[float, list[np.ndarray]], laws: list[Law] | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Labels, lengths, and for each prior and drift the best score (without laws) or the four features, of every text of the sample,
    by the weights of the other half."""
    held = sample.sparkSession.sparkContext.broadcast((words, weights, laws))
    combos = list(product(PRIORS, DRIFTS))

    def run(batches: Batches) -> Batches:
        words, weights, laws = held.value
        for b in batches:
            out, n = [], []
            for text, fold in zip(b.column("text"), b.column("fold").to_pylist(), strict=True):
                rows, found = words.rows(text.as_py()), []
                for i, (alpha, drift) in enumerate(combos):
                    s = segments(weights[alpha][1 - fold][rows] - np.float32(drift))
                    found += [max(s, default=(0.0,))[0]] if laws is None else features(s, len(rows), laws[i])
                n.append(len(rows))
                out.append(found)
            yield pa.RecordBatch.from_arrays([b.column("toxic"), pa.array(n, pa.int64()), pa.array(out, pa.list_(pa.float64()))], names=["toxic", "n", "found"])

    got = sample.mapInArrow(freed(run), "toxic int, n long, found array<double>").toArrow()  # at most 2 * max_docs ids, a few numbers each
    held.unpersist()
    found = got.column("found").combine_chunks()
    return got.column("toxic").to_numpy(), got.column("n").to_numpy(), found.flatten().to_numpy().reshape(len(found), len(combos), -1)


def train(docs: DataFrame, labels: DataFrame, max_docs: int = MAX_DOCS) -> Model:
    sample = durable(_sample(docs, labels, max_docs), "toxic-sample")
    counts = sample.mapInArrow(freed(_count), "word long, stem long, toxic int, fold int, n long")
    cells = [F.sum(F.when((F.col("toxic") == y) & (F.col("fold") == f), F.col("n")).otherwise(0)).cast("long").alias(f"n{y}{f}") for y in (0, 1) for f in (0, 1)]
    got = counts.groupBy("word").agg(F.min("stem").alias("stem"), *cells).toArrow()  # the words of a bounded sample, numbers only
    hashes = got.column("word").to_numpy().view(np.uint64)
    order = np.argsort(hashes)
    n = {(y, f): got.column(f"n{y}{f}").to_numpy()[order].astype(float) for y in (0, 1) for f in (0, 1)}
    stems, stem_of = np.unique(got.column("stem").to_numpy().view(np.uint64)[order], return_inverse=True)
    words = Words(hashes[order], stems)

    def weights(folds: tuple[int, ...], alpha: float) -> np.ndarray:
        return log_odds(sum(n[0, f] for f in folds), sum(n[1, f] for f in folds), stem_of, len(stems), alpha)

    blank = Model(words, weights((0, 1), PRIORS[0]), DRIFTS[0])
    if not len(order):
        return blank
    halves = {alpha: [weights((f,), alpha) for f in (0, 1)] for alpha in PRIORS}
    y, length, top = _judged(sample, words, halves, None)
    if len(set(y.tolist())) < 2:
        return blank
    clean = y == 0
    laws = [Law.fit(top[clean, i, 0], length[clean]) for i in range(top.shape[1])]
    y, _, found = _judged(sample, words, halves, laws)
    drop_durable(sample)
    share = {r["y"]: r["n"] for r in labels.where(remainder("doc_id") != 0).groupBy(F.col("toxic").cast("int").alias("y")).agg(F.count("*").alias("n")).where("y in (0, 1)").collect()}
    weight = np.where(y == 1, share.get(1, 1) / max(1, (y == 1).sum()), share.get(0, 1) / max(1, (y == 0).sum()))
    best = None
    for i, (alpha, drift) in enumerate(product(PRIORS, DRIFTS)):
        x = np.array([_row(tuple(f)) for f in found[:, i]])
        beta = calibrate(x, y.astype(float), weight)
        p = np.clip(_chances(x, beta), 1e-9, 1 - 1e-9)
        loss = -float((weight * np.where(y == 1, np.log(p), np.log1p(-p))).sum())
        if best is None or loss < best[0]:
            best = (loss, alpha, drift, laws[i], beta)
    _, alpha, drift, law, beta = best
    model = Model(words, weights((0, 1), alpha), drift)
    model.law, model.beta = law, beta
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """Scores every row of docs, whole texts; the best passage is given in tokens."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Batches) -> Batches:
        for b in batches:
            m, out = held.value, []
            for text in b.column(1):
                w = m.weigh(text.as_py())
                segs = segments(w)
                f = features(segs, len(w), m.law)
                s = m.score(f)
                x, a, z = max(segs, default=(0.0, 0, 0))
                out.append((s, int(s >= 0.5), f[2], a, z, x, 10 ** -f[0]))
            cols = list(zip(*out, strict=True)) if out else [[]] * 7
            kinds = [pa.float64(), *[pa.int32()] * 4, pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), *(pa.array(c, t) for c, t in zip(cols, kinds, strict=True))], names=["doc_id", "held_out", "score", "predicted", "n_segments", "best_start", "best_end", "best_score", "p_value"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), (remainder("doc_id") == 0).alias("held_out"))
    return rows.mapInArrow(freed(run), RESULT)


def keep_clean(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs that the model does not reject, unchanged."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Batches) -> Batches:
        for b in batches:
            m = held.value
            keep = []
            for text in b.column(at):
                w = m.weigh(text.as_py())
                keep.append(m.score(features(segments(w), len(w), m.law)) < 0.5)
            yield b.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(freed(run), docs.schema)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))
