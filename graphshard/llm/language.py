"""Language identification, word first.

Known words score by their log frequency in each language. An unseen word is scored by its longest character n-grams
(``MAX_GRAM`` letters, with word edges) that are known, shorter ones where no longer one is. A text's language is the
one with the greatest mean score over its words; its score is the posterior share of that language.

The model is learned from at most ``max_docs`` training rows a language (the least hashes of their ids); it keeps every language, every word seen
``LEAST`` times in that sample and every n-gram. Log frequencies are held sparsely: a floor for each language, and what lies above it.
Texts that are null or have no letter are ``und`` with score 0, as are all texts without training rows. A text with letters of which no n-gram is
known gets the language with most training rows, and that language's share of them as score. Repeated rows are scored once each.
"""

from __future__ import annotations

from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphshard.llm.common import CACHE_WORDS, Batches, HashIndex, drop_durable, durable, freed, hashes_of, remainder, remembered, table

RESULT = "doc_id long, held_out boolean, lang_pred string, score double"
MAX_DOCS, MAX_GRAM, LEAST, SMOOTH, BLOCK = 4_000, 4, 2, 0.1, 200_000
_LETTERS = regex.compile(r"\p{L}+")
_STRIP = ".,;:!?\"'()[]{}*%&$#@-_/\\<>|~`^+=0123456789"


def chunks(text: str) -> list[str]:
    return text.lower().split()


def grams(word: str, n: int) -> list[str]:
    w = f" {word} " if n > 1 else word
    return [w[i : i + n] for i in range(len(w) - n + 1)]


def words_of(chunk: str) -> list[str]:
    bare = chunk.strip(_STRIP)
    return [bare] if bare.isalpha() else _LETTERS.findall(chunk)


def _hashes(items: list[str]) -> np.ndarray:
    return hashes_of(x.encode("utf-8", "surrogatepass") for x in items)


class Frequencies:
    """Log frequencies of items by language, as a floor a language and sparse rows above it."""

    def __init__(self, item: np.ndarray, lang: np.ndarray, n: np.ndarray, langs: int):
        order = np.lexsort((lang, item))
        item, self.lang, n = item[order], lang[order].astype(np.int32), n[order].astype(float)
        hashes, self.start = np.unique(item, return_index=True)
        self.start = np.append(self.start, len(item))
        self.index = HashIndex(hashes)
        mass = np.bincount(self.lang, n, langs) + SMOOTH * max(1, len(hashes))
        self.floor = np.log(SMOOTH / mass)
        self.above = (np.log((n + SMOOTH) / mass[self.lang]) - self.floor[self.lang]).astype(np.float32)

    def scores(self, rows: np.ndarray) -> np.ndarray:
        """A dense row of scores for each known item."""
        out = np.tile(self.floor, (len(rows), 1))
        size = self.start[rows + 1] - self.start[rows]
        at = np.repeat(self.start[rows], size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        out[np.repeat(np.arange(len(rows)), size), self.lang[at]] += self.above[at]
        return out


class Model:
    #: Chunks that this worker has scored: chunk -> row of ``_table``; kept while a partition lasts.
    _INDEX: dict[str, int] = remembered({})

    def __init__(self, langs: list[str], share: np.ndarray, word: Frequencies | None, gram: Frequencies | None):
        self.langs, self.share, self.word, self.gram = langs, share, word, gram
        self._table = np.zeros((0, len(langs) + 1))

    def word_scores(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Scores of distinct words, and which of them could be scored at all."""
        out, done = np.zeros((len(words), len(self.langs))), np.zeros(len(words), bool)
        row = self.word.index.find(_hashes(words))
        done[row >= 0] = True
        out[done] = self.word.scores(row[done])
        for n in range(MAX_GRAM, 0, -1):
            todo = np.flatnonzero(~done)
            if not len(todo):
                break
            parts = [grams(words[i], n) for i in todo]
            owner = np.repeat(todo, [len(p) for p in parts])
            row = self.gram.index.find(_hashes(list(chain.from_iterable(parts))))
            owner, row = owner[row >= 0], row[row >= 0]
            kinds, back = np.unique(row, return_inverse=True)
            add = np.zeros_like(out)
            np.add.at(add, owner, self.gram.scores(kinds)[back])
            seen = np.bincount(owner, minlength=len(words))
            hit = seen > 0
            out[hit] = add[hit] / seen[hit, None]
            done |= hit
        return out, done

    def learn(self, found: set[str]) -> None:
        """Adds the summed scores of the words of new chunks, and their number, to the table."""
        have = self._INDEX
        new = list(found.difference(have)) if have else list(found)
        if not new:
            return
        if not have or len(have) + len(new) > CACHE_WORDS:
            have.clear()
            self._table = np.zeros((0, len(self.langs) + 1))
            new = list(found)
        ws = [words_of(c) for c in new]
        kinds = list(dict.fromkeys(chain.from_iterable(ws)))
        place = {w: i for i, w in enumerate(kinds)}
        score, done = self.word_scores(kinds)
        rows = np.concatenate([score, done[:, None]], axis=1) if kinds else np.zeros((0, len(self.langs) + 1))
        owner = np.repeat(np.arange(len(new)), [len(w) for w in ws])
        add = np.zeros((len(new), len(self.langs) + 1))
        np.add.at(add, owner, rows[[place[w] for w in chain.from_iterable(ws)]])
        have.update(zip(new, range(len(self._table), len(self._table) + len(new)), strict=True))
        self._table = np.concatenate([self._table, add])

    def _totals(self, texts: list[list[str]]) -> list[np.ndarray]:
        """Summed word scores, and the number of words, of each text's chunks."""
        self.learn(set(chain.from_iterable(texts)))
        at = np.fromiter(map(self._INDEX.__getitem__, chain.from_iterable(texts)), np.int64)
        cuts = np.cumsum([len(t) for t in texts])[:-1]
        return [self._table[x].sum(0) for x in np.split(at, cuts)]

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        """Language and score of each text of a batch; new chunks are learned for some ``BLOCK`` characters at a time."""
        out: list[tuple[str, float]] = [("und", 0.0)] * len(texts)
        able = [i for i, t in enumerate(texts) if t and self.langs and _LETTERS.search(t)]
        while able:
            block, size = 0, 0
            while block < len(able) and size < BLOCK:
                size += len(texts[able[block]])
                block += 1
            now, able = able[:block], able[block:]
            for i, t in zip(now, self._totals([chunks(texts[i]) for i in now]), strict=True):
                if not t[-1]:
                    best = int(self.share.argmax())
                    out[i] = (self.langs[best], float(self.share[best]))
                    continue
                s = t[:-1] / t[-1] ** 0.5
                p = np.exp(s - s.max())
                best = int(p.argmax())
                out[i] = (self.langs[best], float(p[best] / p.sum()))
        return out


def _count(batches: Batches) -> Batches:
    """Counts of words and of n-grams (of word types) by language, items as hashes: one batch a partition of the bounded sample."""
    c: Counter = Counter()
    for b in batches:
        for text, lang in zip(b.column("text"), b.column("lang").to_pylist(), strict=True):
            for w, n in Counter(x for k in chunks(text.as_py() or "") for x in _LETTERS.findall(k)).items():
                c[w, lang] += n
    g: Counter = Counter()
    for (w, lang), n in c.items():
        for k in range(1, MAX_GRAM + 1):
            for x in grams(w, k):
                g[x, lang] += min(n, 3)
    for kind, counts in ((0, c), (1, g)):
        ks = list(counts)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ks), kind, np.int32)), pa.array(_hashes([k[0] for k in ks]).view(np.int64)), pa.array([k[1] for k in ks], pa.string()), pa.array(np.fromiter(counts.values(), np.int64, len(ks)))], names=["kind", "item", "lang", "n"])


def train(docs: DataFrame, max_docs: int = MAX_DOCS) -> Model:
    rows = docs.where("lang is not null").where(remainder("doc_id") != 0)
    ids = rows.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"))
    ids = ids.where("doc_id is not null").withColumn("h", F.xxhash64("doc_id"))
    sizes = ids.groupBy("lang").agg(F.count("*").alias("n"))
    seen = sorted((r["lang"], r["n"]) for r in sizes.collect())  # a row a language
    langs = [x for x, _ in seen]
    if not langs:
        return Model([], np.zeros(0), None, None)
    # The least hashes of each language: a cut of the hash range that leaves a few times max_docs rows first, so that
    # the exact choice by rank sorts a bounded number of rows.
    reach = docs.sparkSession.createDataFrame([(x, min(1.0, 3.0 * max_docs / n)) for x, n in seen], "lang string, reach double")
    ids = ids.join(F.broadcast(reach), "lang").where(F.abs(F.col("h") / 2.0**63) <= F.col("reach"))
    w = Window.partitionBy("lang").orderBy("h", "doc_id")
    some = ids.withColumn("k", F.row_number().over(w)).where(f"k <= {max_docs}").select("doc_id").dropDuplicates()
    sample = rows.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).join(F.broadcast(some), "doc_id", "left_semi")
    counts = durable(sample.mapInArrow(freed(_count), "kind int, item long, lang string, n long"), "lang-counts")
    place = {x: i for i, x in enumerate(langs)}

    def kept(kind: int, least: int) -> Frequencies:
        own = counts.where(f"kind = {kind}").groupBy("item", "lang").agg(F.sum("n").alias("n"))
        if least > 1:
            own = own.withColumn("t", F.sum("n").over(Window.partitionBy("item"))).where(f"t >= {least}").drop("t")
        got = own.toArrow()  # items of a bounded sample, numbers and language names
        named = got.column("lang").combine_chunks().dictionary_encode()
        to = np.array([place[x] for x in named.dictionary.to_pylist()], np.int64)
        lang = to[named.indices.to_numpy()] if len(to) else np.zeros(0, np.int64)
        return Frequencies(got.column("item").to_numpy().view(np.uint64), lang, got.column("n").to_numpy(), len(langs))

    word, gram = kept(0, LEAST), kept(1, 1)
    drop_durable(counts)
    n = np.array([x for _, x in seen], float)
    return Model(langs, n / n.sum(), word, gram)


def identify(docs: DataFrame, model: Model) -> DataFrame:
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Batches) -> Batches:
        for b in batches:
            got = held.value.predict(b.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), (remainder("doc_id") == 0).alias("held_out"))
    return rows.mapInArrow(freed(run), RESULT)


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return identify(docs, train(docs))
