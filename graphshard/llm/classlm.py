"""Class-based n-gram language model.

Items - every word that makes up at least ``2 ** -RARE`` of all tokens, and spelling groups (the last letters, hashed) for the words below that -
are put into ``CLASSES`` classes by exchange clustering, which moves an item to the class that most raises the likelihood of the corpus under class bigrams. It
starts with the ``START_WORDS`` most frequent words and the groups, moved one at a time; every other word begins in its group's class. Then all items are
exchanged in rounds: half of them are moved at once, each to its best class against the class bigrams of the round's start, from counts of its neighbours'
classes that the executors add up; a round that lowers the likelihood keeps only the quarter of its moves that gain most.

A token's probability is P(class | class before) times P(word | class); each class leaves half a count for a word it has not seen, so probabilities add up to one.

Word counts cover every training text. They are counted in the partitions, added up by word and kept as a table, as are the counts of item pairs. What is on the
driver or broadcast is bounded: the items (at most ``2 ** RARE`` words, since each makes up so much of the corpus), one class each, class bigrams, and the counts of the
``HEAD_WORDS`` most frequent words. Every other word meets its count in a join: no such word holds more than a ``HEAD_WORDS``-th of all tokens, so that join has no hot key.

A text is its words and one end. Null and empty texts are the end alone. Without training rows every word is unseen. Repeated rows
are counted and scored once each. Rows may have any id, also null.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm.common import CACHE_WORDS, Batches, HashIndex, drop_durable, durable, freed, hashes_of, remainder, remembered, table, words

HEAD_WORDS, START_WORDS, GROUPS, CLASSES, PASSES, ROUNDS, RARE, LEAST = 60_000, 500, 523, 64, 12, 2, 18, 3
#: Characters of text that a worker turns into items at a time.
BLOCK = 200_000
#: The end of a text; no word holds a space. It is item 0, spelling groups follow, then words by hash.
END = b" "
FIRST = 1 + GROUPS
RESULT = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def spelling_group(w: bytes) -> int:
    """The group of a word that is no item itself: its last two letters, with what punctuation follows them."""
    return 1 + zlib.crc32(w.decode("utf-8", "ignore")[-2:].encode()) % GROUPS


def _text_rows(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def blocks(texts: list[str | None]) -> Iterator[list[str | None]]:
    """The texts in runs of about BLOCK characters."""
    now, size = [], 0
    for t in texts:
        now.append(t)
        size += len(t or "")
        if size >= BLOCK:
            yield now
            now, size = [], 0
    if now:
        yield now


def stream(texts: list[str | None]) -> tuple[list[bytes], np.ndarray]:
    """The words of some texts, each text followed by an end, and where each text begins."""
    out: list[bytes] = []
    start = []
    for t in texts:
        start.append(len(out))
        out += words(t)
        out.append(END)
    return out, np.array(start, np.int64)


def count_words(train: DataFrame, most: int = 200_000) -> DataFrame:
    """(word, n) over all training texts, ends included. A task sends what it holds on reaching ``most`` distinct words."""

    def run(batches: Batches) -> Batches:
        c: Counter = Counter()
        for b in batches:
            for t in b.column(0):
                c.update(words(t.as_py()))
                if len(c) > most:
                    yield pa.RecordBatch.from_arrays([pa.array(c.keys(), pa.binary()), pa.array(c.values(), pa.int64())], names=["word", "n"])
                    c = Counter()
            c[END] += b.num_rows
        yield pa.RecordBatch.from_arrays([pa.array(c.keys(), pa.binary()), pa.array(c.values(), pa.int64())], names=["word", "n"])

    return train.select("text").mapInArrow(freed(run), "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")).where("n > 0")


class Items:
    """word -> item, for the words of a text at a time; a worker keeps what it has looked up while its partition lasts."""

    _KNOWN: dict[bytes, int] = remembered({})

    def __init__(self, hashes: np.ndarray, groups: np.ndarray):
        self.index, self.groups, self.count = HashIndex(hashes), groups, FIRST + len(hashes)

    def look_up(self, found: list[bytes]) -> np.ndarray:
        at = self.index.find(hashes_of(found))
        return np.array([0 if w == END else spelling_group(w) if i < 0 else FIRST + i for w, i in zip(found, at.tolist(), strict=True)], np.int64)

    def of(self, ws: list[bytes]) -> np.ndarray:
        have = self._KNOWN
        try:
            return np.fromiter(map(have.__getitem__, ws), np.int64, len(ws))
        except KeyError:
            new = list(set(ws).difference(have))
        if len(have) + len(new) > CACHE_WORDS:
            have.clear()
            new = list(set(ws))
        have.update(zip(new, self.look_up(new).tolist(), strict=True))
        return np.fromiter(map(have.__getitem__, ws), np.int64, len(ws))


def frequent(vocab: DataFrame, total: int) -> tuple[Items, np.ndarray]:
    """The items, and the count of each word among them."""

    def run(batches: Batches) -> Batches:
        for b in batches:
            ws = b.column(0).to_pylist()
            yield pa.RecordBatch.from_arrays([pa.array(hashes_of(ws).view(np.int64)), b.column(1), pa.array([spelling_group(w) for w in ws], pa.int32())], names=["h", "n", "g"])

    rows = vocab.where(F.col("n") >= max(LEAST, total >> RARE)).where(F.col("word") != F.lit(END))
    got = rows.select("word", "n").mapInArrow(freed(run), "h long, n long, g int").toArrow()  # at most 2 ** RARE rows
    hashes = got.column("h").to_numpy().view(np.uint64)
    hashes, at = np.unique(hashes, return_index=True)
    return Items(hashes, got.column("g").to_numpy()[at]), got.column("n").to_numpy()[at]


class Sums:
    """Adds up counts by code; gives them out whenever it holds ``most``."""

    def __init__(self, most: int = 2_000_000):
        self.most, self.codes, self.counts, self.size = most, [], [], 0

    def add(self, codes: np.ndarray, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray] | None:
        """The sums so far, if there are enough of them. Either all or no codes come with counts."""
        self.codes.append(codes)
        if counts is not None:
            self.counts.append(counts)
        self.size += len(codes)
        return self.take() if self.size > self.most else None

    def take(self) -> tuple[np.ndarray, np.ndarray]:
        codes, counts = np.concatenate(self.codes or [np.zeros(0, np.int64)]), self.counts
        self.codes, self.counts, self.size = [], [], 0
        if not counts:
            return np.unique(codes, return_counts=True)
        kinds, back = np.unique(codes, return_inverse=True)
        return kinds, np.bincount(back, np.concatenate(counts), len(kinds)).astype(np.int64)


def count_pairs(train: DataFrame, items: Items) -> DataFrame:
    """(pair, n): how often an item follows an item; an end precedes the first word of a text. ``pair`` is first * items + second."""
    held = train.sparkSession.sparkContext.broadcast(items)

    def run(batches: Batches) -> Batches:
        items, sums = held.value, Sums()
        for b in batches:
            for texts in blocks(b.column(0).to_pylist()):
                at = items.of(stream(texts)[0])
                if (got := sums.add(np.concatenate(([0], at[:-1])) * items.count + at)) is not None:
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in got], names=["pair", "n"])
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in sums.take()], names=["pair", "n"])

    out = durable(train.select("text").mapInArrow(freed(run), "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")), "pairs")
    held.unpersist()
    return out


def grid(pairs: DataFrame, items: Items, of: np.ndarray, size: int) -> np.ndarray:
    """Pair counts with every item replaced by ``of`` it: (size, size)."""
    held, many = pairs.sparkSession.sparkContext.broadcast(of), items.count

    def run(batches: Batches) -> Batches:
        of, out = held.value, np.zeros(size * size, np.int64)
        for b in batches:
            p = b.column(0).to_numpy()
            np.add.at(out, of[p // many].astype(np.int64) * size + of[p % many], b.column(1).to_numpy())
        some = np.flatnonzero(out)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(out[some])], names=["cell", "n"])

    got = pairs.mapInArrow(freed(run), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()  # at most size ** 2 rows
    held.unpersist()
    out = np.zeros(size * size)
    out[got.column("cell").to_numpy()] = got.column("n").to_numpy()
    return out.reshape(size, size)


def _f(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def likelihood(big: np.ndarray) -> float:
    """What of the corpus's log likelihood depends on the classes."""
    return float(_f(big).sum() - _f(big.sum(0)).sum() - _f(big.sum(1)).sum())


def gains(big: np.ndarray, r: np.ndarray, q: np.ndarray, own: float) -> np.ndarray:
    """What joining each class adds, for an item that is in none: its counts with classes to its right and left, and with itself."""
    row, col, d = big.sum(1), big.sum(0), np.arange(len(big))
    base = _f(big)
    gain = (_f(big + r[None, :]) - base).sum(1) + (_f(big + q[:, None]) - base).sum(0)
    gain += _f(big[d, d] + r + q + own) - _f(big[d, d] + r) - _f(big[d, d] + q) + _f(big[d, d])
    gain -= _f(row + r.sum() + own) - _f(row) + _f(col + q.sum() + own) - _f(col)
    gain[0] = -np.inf  # class 0 is the end's own
    return gain


def exchange(pairs: np.ndarray, classes: int = CLASSES, passes: int = PASSES) -> np.ndarray:
    """A class for each item, one move at a time; item 0, the end, keeps class 0 for itself."""
    items = len(pairs)
    order = np.argsort(-pairs.sum(1), kind="stable")
    order = order[order != 0]
    of = np.zeros(items, int)
    of[order] = 1 + np.arange(len(order)) % (classes - 1)
    one = np.eye(classes)[of]
    big = one.T @ pairs @ one
    after, before = pairs @ one, pairs.T @ one  # counts of an item with classes on its right, on its left
    for _ in range(passes):
        moved = 0
        for i in order.tolist():
            own = pairs[i, i]
            r, q = after[i].copy(), before[i].copy()
            if not r.sum() + q.sum():
                continue
            here = of[i]
            r[here] -= own
            q[here] -= own
            big[here, :] -= r
            big[:, here] -= q
            big[here, here] -= own
            gain = gains(big, r, q, own)
            best = int(gain.argmax())
            if gain[best] <= gain[here] + 1e-9:
                best = here
            big[best, :] += r
            big[:, best] += q
            big[best, best] += own
            if best != here:
                moved += 1
                of[i] = best
                after[:, here] -= pairs[:, i]
                after[:, best] += pairs[:, i]
                before[:, here] -= pairs[i, :]
                before[:, best] += pairs[i, :]
        if not moved:
            break
    return of


def _moves(pairs: DataFrame, items: Items, of: np.ndarray, big: np.ndarray, half: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Items of one half that would gain by moving, where to, and how much, each on its own against the classes as they are."""
    held, many, classes = pairs.sparkSession.sparkContext.broadcast((of, big)), items.count, len(big)

    def neighbours(batches: Batches) -> Batches:
        of, sums, cells = held.value[0], Sums(), 2 * classes + 1
        for b in batches:
            p, n = b.column(0).to_numpy(), b.column(1).to_numpy()
            a, z = p // many, p % many
            mine, theirs, same = (a % 2 == half) & (a > 0), (z % 2 == half) & (z > 0), (a == z) & (a % 2 == half) & (a > 0)
            codes = np.concatenate([a[mine] * cells + of[z[mine]], z[theirs] * cells + classes + of[a[theirs]], a[same] * cells + 2 * classes])
            if (got := sums.add(codes, np.concatenate([n[mine], n[theirs], n[same]]))) is not None:
                yield pa.RecordBatch.from_arrays([pa.array(got[0] // cells), pa.array(got[0] % cells), pa.array(got[1])], names=["item", "cell", "n"])
        got = sums.take()
        yield pa.RecordBatch.from_arrays([pa.array(got[0] // cells), pa.array(got[0] % cells), pa.array(got[1])], names=["item", "cell", "n"])

    def best(batches: Batches) -> Batches:
        of, big = held.value
        for b in batches:
            out = []
            for i, found in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                c = np.zeros(2 * classes + 1)
                for x in found:
                    c[x["cell"]] = x["n"]
                here, own = int(of[i]), c[-1]
                r, q = c[:classes].copy(), c[classes:-1].copy()
                r[here] -= own
                q[here] -= own
                rest = big.copy()
                rest[here, :] -= r
                rest[:, here] -= q
                rest[here, here] -= own
                gain = gains(rest, r, q, own)
                to = int(gain.argmax())
                if gain[to] > gain[here] + 1e-9:
                    out.append((i, to, gain[to] - gain[here]))
            yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int64()), pa.array([o[1] for o in out], pa.int64()), pa.array([o[2] for o in out], pa.float64())], names=["item", "to", "gain"])

    near = pairs.mapInArrow(freed(neighbours), "item long, cell long, n long").repartition("item")
    near = near.groupBy("item", "cell").agg(F.sum("n").alias("n")).groupBy("item").agg(F.collect_list(F.struct("cell", "n")).alias("found"))  # at most 2 * CLASSES + 1 cells an item
    got = near.mapInArrow(freed(best), "item long, to long, gain double").toArrow()  # at most a row an item
    held.unpersist()
    return tuple(got.column(c).to_numpy() for c in ("item", "to", "gain"))


def cluster(pairs: DataFrame, items: Items, counts: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """A class for each item, and the class bigram counts."""
    top = np.argsort(-counts, kind="stable")[:START_WORDS]
    # The start: every word stands for its group, but for the most frequent ones.
    coarse = np.concatenate([np.arange(FIRST), items.groups])
    coarse[FIRST + top] = FIRST + np.arange(len(top))
    counted = grid(pairs, items, coarse, FIRST + START_WORDS)
    start = exchange(counted)
    of, one = start[coarse].astype(np.int16), np.eye(CLASSES)[start]
    big = one.T @ counted @ one
    now = likelihood(big)
    for r in range(rounds):
        item, to, gain = _moves(pairs, items, of, big, r % 2)
        order = np.argsort(-gain, kind="stable")
        while len(order):
            new = of.copy()
            new[item[order]] = to[order]
            tried = grid(pairs, items, new, CLASSES)
            if likelihood(tried) > now:
                of, big, now = new, tried, likelihood(tried)
                break
            order = order[: len(order) // 4]
    return of, big


class Model:
    """What is broadcast: head words with counts, the class of each item, transitions, and each class's denominator."""

    #: token -> row of ``_class`` and ``_low``; a worker keeps it while its partition lasts.
    _ROWS: dict[bytes, int] = remembered({})

    def __init__(self, items: Items, of: np.ndarray, head: np.ndarray, counts: np.ndarray, step: np.ndarray, mass: np.ndarray, total: int, kinds: int):
        self.items, self.of, self.head, self.low = items, of, HashIndex(head), np.append(np.log10(counts + 0.5), np.nan)
        self.step, self.mass, self.total, self.kinds = step, mass, total, kinds
        self._class, self._low = np.zeros(0, np.int64), np.zeros(0)

    def _rows(self, ws: list[bytes]) -> np.ndarray:
        have = self._ROWS
        if not have:
            self._class, self._low = np.zeros(0, np.int64), np.zeros(0)
        try:
            return np.fromiter(map(have.__getitem__, ws), np.int64, len(ws))
        except KeyError:
            new = list(set(ws).difference(have))
        if len(have) + len(new) > CACHE_WORDS:
            have.clear()
            self._class, self._low = np.zeros(0, np.int64), np.zeros(0)
            new = list(set(ws))
        at = len(self._class)
        self._class = np.concatenate([self._class, self.of[self.items.look_up(new)]])
        self._low = np.concatenate([self._low, self.low[self.head.find(hashes_of(new))]])
        have.update(zip(new, range(at, at + len(new)), strict=True))
        return np.fromiter(map(have.__getitem__, ws), np.int64, len(ws))

    def texts(self, texts: list[str | None]) -> list[tuple[int, int, float, float, dict[bytes, int]]]:
        """Of each text: tokens, head tokens, log10 of their numerators, transitions less denominators, and the other words' counts."""
        ws, start = stream(texts)
        rows = self._rows(ws)
        at, low = self._class[rows], self._low[rows]
        moves = self.step[np.concatenate(([0], at[:-1])), at] - self.mass[at]  # an end comes before each text
        unknown = np.isnan(low)
        ends = np.append(start[1:], len(ws))
        rest = [Counter([ws[i] for i in np.flatnonzero(unknown[a:z]) + a]) for a, z in zip(start.tolist(), ends.tolist(), strict=True)]
        tail, size = np.add.reduceat(unknown.astype(np.int64), start), ends - start
        return list(zip(size.tolist(), (size - tail).tolist(), np.add.reduceat(np.where(unknown, 0.0, low), start).tolist(), np.add.reduceat(moves, start).tolist(), rest, strict=True))


def train(vocab: DataFrame, docs: DataFrame) -> Model:
    spark = vocab.sparkSession
    total, kinds = (int(x or 0) for x in vocab.agg(F.sum("n"), F.count("*")).first())
    items, counts = frequent(vocab, total)
    pairs = count_pairs(docs, items)
    of, big = cluster(pairs, items, counts)
    drop_durable(pairs)
    held = spark.sparkContext.broadcast((items, of))

    def sizes(batches: Batches) -> Batches:
        (items, of), out = held.value, np.zeros((CLASSES, 2), np.int64)
        for b in batches:
            c = of[items.look_up(b.column(0).to_pylist())]
            np.add.at(out, c, np.stack([b.column(1).to_numpy(), np.ones(b.num_rows, np.int64)], axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(CLASSES)), pa.array(out[:, 0]), pa.array(out[:, 1])], names=["class", "n", "kinds"])

    got = vocab.select("word", "n").mapInArrow(freed(sizes), "class long, n long, kinds long").groupBy("class").agg(F.sum("n").alias("n"), F.sum("kinds").alias("kinds")).collect()
    held.unpersist()
    mass = np.full(CLASSES, 0.5)
    for r in got:
        mass[r["class"]] = r["n"] + 0.5 * (r["kinds"] + 1)
    share = (big.sum(0) + 0.1) / (big.sum() + 0.1 * CLASSES)
    step = np.log10((big + share) / (big.sum(1, keepdims=True) + 1))
    top = vocab.orderBy(F.desc("n"), "word").limit(HEAD_WORDS).toArrow()  # bounded
    head, at = np.unique(hashes_of(top.column("word").to_pylist()), return_index=True)
    return Model(items, of, head, top.column("n").to_numpy()[at], step, np.log10(mass), total, kinds)


def score(docs: DataFrame, model: Model, vocab: DataFrame, held_out: Column) -> DataFrame:
    """One row per row of ``docs`` with both scores."""
    spark = docs.sparkSession
    held = spark.sparkContext.broadcast(model)
    base_mass = math.log10(model.total + 0.5 * (model.kinds + 1))

    def run(batches: Batches) -> Batches:
        for b in batches:
            got = [row for texts in blocks(b.column(1).to_pylist()) for row in held.value.texts(texts)]
            cols = list(zip(*got, strict=True)) if got else [[]] * 5
            rest = pa.array([list(r.items()) for r in cols[4]], pa.map_(pa.binary(), pa.int64()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.float64()), pa.array(cols[3], pa.float64()), rest], names=["doc_id", "held_out", "n_tokens", "known", "top", "moves", "rest"])

    rows = _text_rows(docs).withColumn("held_out", held_out)
    first = rows.mapInArrow(freed(run), "doc_id long, held_out boolean, n_tokens long, known long, top double, moves double, rest map<binary,bigint>")
    first = durable(first.withColumn("row", F.monotonically_increasing_id()), "lm-rows")
    tail = first.select("row", F.explode("rest").alias("word", "k"))
    seen = tail.join(vocab, "word", "left").groupBy("row").agg(F.sum(F.when(F.col("n").isNotNull(), F.col("k")).otherwise(0)).alias("more"), F.sum(F.col("k") * F.log10(F.coalesce("n", F.lit(0)) + 0.5)).alias("low"))
    out = first.drop("rest").join(seen, "row", "left")
    above = F.col("top") + F.coalesce("low", F.lit(0.0))
    return out.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("more", F.lit(0))).alias("n_known"), F.lit(model.total).cast("long").alias("train_tokens"), (above - F.col("n_tokens") * F.lit(base_mass)).alias("base_score"), (above + F.col("moves")).alias("score"))


def op7_class_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    training = _text_rows(docs.where(remainder("doc_id") != 1))
    vocab = durable(count_words(training), "vocabulary")
    model = train(vocab, training)
    return score(docs, model, vocab, remainder("doc_id") == 1)
