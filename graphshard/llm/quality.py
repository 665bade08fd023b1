"""Quality classifier from weak labels.

Overlapping heuristics vote good, bad or nothing on every text. Expectation-maximisation over the counts of vote patterns - at most 3 ** labellers
numbers, gathered from all rows - estimates how each heuristic votes on good and on bad texts, and with it the posterior of every pattern. Posteriors label a bounded
sample (``max_docs`` least hashes of ids), on which a linear scorer over hashed words and word shapes is fitted; it scores every row.

No gold label is read. Null and empty texts get the votes of an empty text. An empty table gives an empty result. Repeated rows are scored once each.
"""

from __future__ import annotations

import math
import unicodedata
import zlib
from collections import Counter
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm.common import CACHE_WORDS, Batches, drop_durable, durable, freed, remembered, table

MAX_DOCS, BITS, EPOCHS = 6_000, 16, 8
ABSTAIN, BAD, GOOD = 0, 1, 2
RESULT = "doc_id long, score double, predicted int, votes string, posterior double"
_LETTER = regex.compile(r"\p{L}")


@cache
def _kinds() -> np.ndarray:
    """For every code point of the basic plane: 1 letter, 3 upper-case letter, 4 neither letter, digit nor white space. Others count as letters."""
    out = np.zeros(65536, np.uint8)
    for i in range(65536):
        c = chr(i)
        k = unicodedata.category(c)
        out[i] = (3 if k == "Lu" else 1) if k[0] == "L" else 0 if k[0] == "N" or c.isspace() else 4
    return out


def character_counts(text: str) -> tuple[int, int, int]:
    """Letters, upper-case letters, and marks of a text."""
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    n = np.bincount(_kinds()[np.minimum(points, 65535)], minlength=5)
    beyond = int((points > 65535).sum())
    return int(n[1] + n[3]) + beyond, int(n[3]), int(n[4]) - (beyond if _kinds()[65535] == 4 else 0)


def _vote(x: float, bad: float, good: float = -1.0) -> int:
    """Bad from the one bound up; good up to the other, for heuristics whose silence means something."""
    return BAD if x >= bad else GOOD if x <= good else ABSTAIN


def votes(text: str | None) -> tuple[int, ...]:
    t = text or ""
    ws = t.split()
    n = len(ws)
    chars = len(t)
    if not n:
        return (BAD, *[ABSTAIN] * 7)
    letters, upper, marks = character_counts(t)
    c = Counter(ws)
    lines = [x for x in t.split("\n") if x.strip()]
    ends = sum(1 for w in ws if w[-1] in ".!?")
    return (
        _vote(marks / chars, 0.085),
        _vote(upper / max(1, letters), 0.4),
        _vote(sum(a == b for a, b in zip(ws, ws[1:], strict=False)) / n, 0.15),
        _vote(1 - len(c) / n, 0.9),
        _vote(sum(1 for w in ws if not w[0].isalpha() and not _LETTER.search(w)) / n, 0.12),
        _vote(1 - len(set(lines)) / len(lines), 0.3) if len(lines) > 2 else ABSTAIN,
        _vote(abs(ends / n - 0.15), 0.35, 0.12) if n >= 20 else ABSTAIN,
        _vote(sum(w[-1] in "!%*&$#@" for w in ws) / n, 0.1),
    )


NAMES = ("marks", "capitals", "stutter", "vocabulary", "wordless", "lines", "sentences", "endings")


class LabelModel:
    """Class shares and, per labeller, the chances of its three votes on bad and on good texts."""

    def __init__(self, prior: np.ndarray, table: np.ndarray):
        self.prior, self.table = prior, table

    def posterior(self, patterns: np.ndarray) -> np.ndarray:
        """Chance of 'good' for rows of votes. Silence is a vote of its own: a heuristic that looks for one fault says much by it."""
        logs = np.log(self.prior)[None, :].repeat(len(patterns), 0)
        for j in range(patterns.shape[1]):
            logs += np.log(self.table[j][:, patterns[:, j]]).T
        logs -= logs.max(axis=1, keepdims=True)
        p = np.exp(logs)
        return p[:, 1] / p.sum(axis=1)

    @classmethod
    def fit(cls, patterns: np.ndarray, counts: np.ndarray, rounds: int = 100) -> LabelModel:
        k = patterns.shape[1] if patterns.ndim == 2 else len(NAMES)
        table = np.empty((k, 2, 3))
        table[:, 0], table[:, 1] = (0.55, 0.4, 0.05), (0.3, 0.01, 0.69)
        model = cls(np.array([0.15, 0.85]), table)
        for _ in range(rounds if len(counts) else 0):
            good = model.posterior(patterns)
            share = np.stack([(1 - good) * counts, good * counts])
            new = np.empty((k, 2, 3))
            for j in range(k):
                for y in (0, 1):
                    got = np.bincount(patterns[:, j], share[y], 3)
                    # A labeller is taken to be better than chance: two pseudo-counts of the starting table.
                    new[j, y] = (got + 2 * table[j, y]) / (got.sum() + 2)
            prior = (share.sum(axis=1) + 1) / (counts.sum() + 2)
            done = np.abs(new - model.table).max() < 1e-6
            model = cls(prior, new)
            if done:
                break
        return model


def _shape(w: str) -> str:
    return "".join("A" if c.isupper() else "a" if c.isalpha() else "0" if c.isdigit() else c for c in w[-4:])


class Slots(dict):
    """word -> its two hashed features in one number: itself above, its shape below."""

    def __missing__(self, w: str) -> int:
        mask = (1 << BITS) - 1
        v = (zlib.crc32(w.lower().encode("utf-8", "surrogatepass")) & mask) << BITS | zlib.crc32(b"s" + _shape(w).encode("utf-8", "surrogatepass")) & mask
        if len(self) < CACHE_WORDS:
            self[w] = v
        return v


_SLOTS = remembered(Slots())


def features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Hashed features and their values, of unit length together; a stutter mark stands for repeated words."""
    ws = (text or "").split()
    if not ws:
        return np.zeros(1, np.int64), np.ones(1)
    both = np.fromiter(map(_SLOTS.__getitem__, ws), np.int64, len(ws))
    at = np.concatenate([both >> BITS, both & ((1 << BITS) - 1)])
    again = sum(a == b for a, b in zip(ws, ws[1:], strict=False))
    ids, n = np.unique(np.concatenate([at, np.ones(again, np.int64)]), return_counts=True)
    return ids, n / math.sqrt(float((n * n).sum()))


def fit_linear(rows: list[tuple[np.ndarray, np.ndarray]], good: np.ndarray, epochs: int = EPOCHS) -> np.ndarray:
    """Logistic weights by averaged stochastic gradient steps; the last weight is the intercept."""
    w, g = np.zeros((1 << BITS) + 1), np.full((1 << BITS) + 1, 1e-3)
    rng = np.random.default_rng(7)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            ids, x = rows[i]
            d = 1 / (1 + math.exp(-max(-30.0, min(30.0, float(w[ids] @ x) + w[-1])))) - good[i]
            g[ids] += (d * x) ** 2
            g[-1] += d * d
            w[ids] -= 0.3 * d * x / np.sqrt(g[ids])
            w[-1] -= 0.3 * d / math.sqrt(g[-1])
    return w


def train(docs: DataFrame, max_docs: int = MAX_DOCS) -> tuple[LabelModel, np.ndarray]:
    def run(batches: Batches) -> Batches:
        for b in batches:
            got = ["".join(map(str, votes(t.as_py()))) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.string())], names=["doc_id", "votes"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    voted = durable(rows.mapInArrow(freed(run), "doc_id long, votes string"), "votes")
    counted = voted.groupBy("votes").count().collect()  # at most 3 ** 8 rows
    patterns = np.array([[int(c) for c in r["votes"]] for r in counted]).reshape(len(counted), len(NAMES)).astype(int)
    model = LabelModel.fit(patterns, np.array([r["count"] for r in counted], float))
    some = voted.where("doc_id is not null").orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_docs)

    def vectors(batches: Batches) -> Batches:
        for b in batches:
            got = [features(t.as_py()) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("votes"), pa.array([g[0] for g in got], pa.list_(pa.int64())), pa.array([g[1] for g in got], pa.list_(pa.float64()))], names=["votes", "ids", "x"])

    sample = rows.join(F.broadcast(some), "doc_id").select("votes", "text").mapInArrow(freed(vectors), "votes string, ids array<long>, x array<double>").limit(max_docs).toArrow().to_pandas()
    drop_durable(voted)
    if not len(sample):
        return model, np.zeros((1 << BITS) + 1)
    good = model.posterior(np.array([[int(c) for c in v] for v in sample["votes"]]))
    return model, fit_linear([(np.asarray(i), np.asarray(x)) for i, x in zip(sample["ids"], sample["x"], strict=True)], good)


def classify(docs: DataFrame, model: LabelModel, weights: np.ndarray) -> DataFrame:
    held = docs.sparkSession.sparkContext.broadcast((model, weights))

    def run(batches: Batches) -> Batches:
        for b in batches:
            m, w = held.value
            said, score = [], []
            for t in b.column(1):
                text = t.as_py()
                said.append(votes(text))
                ids, x = features(text)
                score.append(1 / (1 + math.exp(-max(-30.0, min(30.0, float(w[ids] @ x) + w[-1])))))
            post = m.posterior(np.array(said).reshape(len(said), len(NAMES)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(score, pa.float64()), pa.array([int(s >= 0.5) for s in score], pa.int32()), pa.array(["".join(map(str, v)) for v in said], pa.string()), pa.array(post, pa.float64())], names=["doc_id", "score", "predicted", "votes", "posterior"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(freed(run), RESULT)


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return classify(docs, *train(docs))
