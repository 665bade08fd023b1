"""Benchmark decontamination: short items found inside long documents.

Items are partitioned by size and documents read through windows that fit each size class (see ``windows``), so that a contained item
has a bounded similarity to some window however long the document is. MinHash bands of a window retrieve items with a miss
probability of at most ``MISS``; each is then verified by exact shingle containment in the whole document.
A window that holds no shingle of any item can share no minimum with one and is passed over.

There are two plans with the same result. While the items' shingles, counted first, are at most ``HELD``, their index is a broadcast of sorted arrays and
documents are read in one pass without a shuffle. Beyond that the index stays a table: one pass over the documents writes the keys of their windows and
those of their shingles that a bitmap of fixed size lets through, and keys, then shingles, are joined with the items'.

Words are runs of letters and digits of the lower-cased text, shingles five of them. An item of one to four words is one
shingle, its whole sequence, and is looked up among the runs of as many words of every document. Null and empty texts contain nothing; items without
words or id are found nowhere; equal items are reported each; repeated rows each.
"""

from __future__ import annotations

import re
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm import windows
from graphshard.llm.common import U64, Batches, durable, freed, mix, overlap, shingle_hashes, table, word_hashes

WIDTH, PERCENT, MISS, HELD = 5, 80, 1e-6, 4_000_000
_WORD = re.compile(r"[^\W_]+")
RESULT = "doc_id long, item_id long, shared long, item_shingles long"


def text_words(text: str | None) -> np.ndarray:
    """Word hashes in text order."""
    return word_hashes(_WORD.findall(text.lower()) if text else [])


def runs(h: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """Shingle hashes in text order; none for fewer than ``width`` words."""
    return shingle_hashes(h, width) if len(h) >= width else np.zeros(0, U64)


def item_shingles(h: np.ndarray) -> tuple[int, np.ndarray]:
    """The shingle width of an item of these words, and its distinct shingles."""
    width = min(WIDTH, max(1, len(h)))
    return width, np.unique(runs(h, width))


class Bands:
    """Band keys of shingle sets and of windows, for the size classes that occur among the items."""

    def __init__(self, classes: list[int], percent: int, miss: float):
        self.classes = sorted(classes)
        self.count = windows.bands_for(self.classes, percent / 100, 1, miss)
        self.seeds = mix(np.arange(self.count, dtype=U64) + U64(4242))[:, None]

    def keys(self, u: np.ndarray, c: int) -> np.ndarray:
        """One key a band: the band, the class and the least seeded hash."""
        with np.errstate(over="ignore"):
            return mix(mix(u[None, :] ^ self.seeds).min(axis=1) ^ mix(self.seeds[:, 0] + U64(c + 1)))

    def window_keys(self, h: np.ndarray, near: np.ndarray, c: int) -> list[np.ndarray]:
        """The keys of the windows of class c around the given places."""
        length, stride = windows.layout(c)
        starts = np.unique((near // stride)[:, None] - np.arange(-(-length // stride))[None, :])
        return [self.keys(w, c) for s in starts[starts >= 0].tolist() if len(w := h[s * stride : s * stride + length])]


def marks(u: np.ndarray, width: int, c: int) -> np.ndarray:
    """Shingle hashes mixed with the width and the size class that they are looked up for."""
    with np.errstate(over="ignore"):
        return mix(u + mix(np.array([64 * width + c + 1], U64)))


class Bitmap:
    """A Bloom filter of ``PROBES`` places a hash: ``bits`` of it, each ``SHIFT`` further on."""

    PROBES, SHIFT, LEAST, MOST = 3, 18, 20, 28

    def __init__(self, bits: int, flags: np.ndarray):
        self.bits, self.flags = bits, flags

    @classmethod
    def sized(cls, n: int) -> int:
        return min(cls.MOST, max(cls.LEAST, (16 * n).bit_length()))

    @classmethod
    def places(cls, h: np.ndarray, bits: int) -> list[np.ndarray]:
        return [(h << U64(cls.SHIFT * j)) >> U64(64 - bits) for j in range(cls.PROBES)]

    @classmethod
    def of(cls, h: np.ndarray) -> Bitmap:
        bits = cls.sized(len(h))
        flags = np.zeros(1 << bits, np.uint8)
        for at in cls.places(h, bits):
            flags[at] = 1
        return cls(bits, np.packbits(flags, bitorder="little"))

    @classmethod
    def of_column(cls, hashes: DataFrame, column: str) -> Bitmap:
        """The same, gathered as at most ``2 ** (MOST - 6)`` words."""
        bits = cls.sized(hashes.count())
        slots = F.array(*(F.shiftrightunsigned(F.shiftleft(column, cls.SHIFT * j), 64 - bits) for j in range(cls.PROBES)))
        got = hashes.select(F.explode(slots).alias("slot")).groupBy(F.shiftright("slot", 6).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(slot & 63 as int))")).alias("x")).toArrow()
        flags = np.zeros(1 << (bits - 6), np.int64)
        flags[got.column("w").to_numpy()] = got.column("x").to_numpy()
        return cls(bits, flags.view(np.uint8))

    def has(self, h: np.ndarray) -> np.ndarray:
        found = np.ones(len(h), bool)
        for at in self.places(h, self.bits):
            found &= (self.flags[at >> U64(3)] >> (at & U64(7)).astype(np.uint8)) & 1 > 0
        return found


class Index:
    """Items as sorted arrays: their sets, the shingles of each class and the items behind each band key."""

    def __init__(self, items: list[tuple[int, str | None]], percent: int, miss: float):
        made = [(i, *item_shingles(h)) for i, t in items if len(h := text_words(t))]
        self.percent = percent
        self.short = {}
        for width in sorted({w for _, w, _ in made if w < WIDTH}):
            own = sorted((int(u[0]), i) for i, w, u in made if w == width)
            self.short[width] = np.array([g for g, _ in own], U64), np.array([i for _, i in own], np.int64)
        long = [(i, u) for i, w, u in made if w == WIDTH]
        self.ids, sets = np.array([i for i, _ in long], np.int64), [u for _, u in long]
        self.start = np.concatenate([[0], np.cumsum([len(u) for u in sets])]).astype(np.int64)
        self.shingles = np.concatenate(sets) if sets else np.zeros(0, U64)
        of = np.array([windows.size_class(len(u)) for u in sets])
        self.bands = Bands(sorted(set(of.tolist())), percent, miss)
        self.classes = {c: np.unique(np.concatenate([sets[k] for k in np.flatnonzero(of == c)])) for c in self.bands.classes}
        keys = np.concatenate([self.bands.keys(u, c) for u, c in zip(sets, of.tolist(), strict=True)]) if sets else np.zeros(0, U64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.owner = keys[order], (np.repeat(np.arange(len(sets)), self.bands.count)[order]).astype(np.int32)
        self.bitmap = Bitmap.of(self.shingles)

    def candidates(self, h: np.ndarray) -> np.ndarray:
        """Items that share a band with some window of the text."""
        near = np.flatnonzero(self.bitmap.has(h))
        if not len(near):
            return near
        found = []
        for c, own in self.classes.items():
            at = near[own[np.minimum(np.searchsorted(own, h[near]), len(own) - 1)] == h[near]]
            if len(at):
                found += self.bands.window_keys(h, at, c)
        if not found:
            return np.zeros(0, np.int64)
        keys = np.unique(np.concatenate(found))
        a, b = np.searchsorted(self.keys, keys), np.searchsorted(self.keys, keys, "right")
        return np.unique(np.concatenate([self.owner[x:y] for x, y in zip(a[b > a], b[b > a], strict=True)] or [np.zeros(0, np.int64)]))

    def contained(self, text: str | None) -> list[tuple[int, int, int]]:
        """(item_id, shared, item shingles) of each item contained in a text."""
        ws, found = text_words(text), []
        for width, (keys, ids) in self.short.items():
            g = np.unique(runs(ws, width))
            for x, y in zip(np.searchsorted(keys, g), np.searchsorted(keys, g, "right"), strict=True):
                found += [(i, 1, 1) for i in ids[x:y].tolist()]
        h = runs(ws)
        cand = self.candidates(h)
        if len(cand):
            u = np.unique(h)
            for k in cand.tolist():
                own = self.shingles[self.start[k] : self.start[k + 1]]
                if 100 * (n := overlap(own, u)) >= self.percent * len(own):
                    found.append((int(self.ids[k]), n, len(own)))
        return found


def _items(items: DataFrame) -> DataFrame:
    return items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null and item_id is not null")


def _shingled(items: DataFrame) -> DataFrame:
    """(key, item_id, width, n, class, shingles, marks): a row an item; ``key`` tells apart items that repeat an id."""

    def run(batches: Batches) -> Batches:
        for b in batches:
            rows = [(i, *item_shingles(h)) for i, t in zip(b.column(0).to_pylist(), b.column(1), strict=True) if len(h := text_words(t.as_py()))]
            columns = [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32()), pa.array([len(r[2]) for r in rows], pa.int64()), pa.array([windows.size_class(len(r[2])) for r in rows], pa.int32()), pa.array([r[2].view(np.int64) for r in rows], pa.list_(pa.int64()))]
            columns.append(pa.array([marks(u, w, windows.size_class(len(u))).view(np.int64) for _, w, u in rows], pa.list_(pa.int64())))
            yield pa.RecordBatch.from_arrays(columns, names=["item_id", "width", "n", "class", "shingles", "marks"])

    made = _items(items).mapInArrow(freed(run), "item_id long, width int, n long, class int, shingles array<long>, marks array<long>")
    return durable(made.withColumn("key", F.monotonically_increasing_id()), "items")


def _held(items: DataFrame, most: int, percent: int, miss: float) -> Index | None:
    """The items as an index, or None where their shingles are more than ``most``. Words bound shingles, so they are counted first."""
    rows = _items(items)
    size = rows.agg(F.sum(F.regexp_count("text", F.lit(r"[\p{L}\p{N}]+")))).first()[0] or 0
    return Index([(r["item_id"], r["text"]) for r in rows.collect()], percent, miss) if size <= most else None


def _by_table(docs: DataFrame, items: DataFrame, percent: int, miss: float) -> DataFrame:
    """(row, item_id, shared, item_shingles) for docs(row, text), with the items' index as a table."""
    spark = docs.sparkSession
    made = _shingled(items)
    bands = Bands([r["class"] for r in made.where(f"width = {WIDTH}").select("class").distinct().collect()], percent, miss)  # at most one class a bit
    short = [r["width"] for r in made.where(f"width < {WIDTH}").select("width").distinct().collect()]
    one = made.select("key", "width", F.explode("shingles").alias("g"))
    bitmap = Bitmap.of_column(made.select(F.explode("marks").alias("m")), "m")
    held = spark.sparkContext.broadcast((bands, short, bitmap))

    def item_keys(batches: Batches) -> Batches:
        bands = held.value[0]
        for b in batches:
            key, sets, classes = b.column("key").to_pylist(), b.column("shingles"), b.column("class").to_pylist()
            found = [bands.keys(np.asarray(u.as_py(), np.int64).view(U64), c) for u, c in zip(sets, classes, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array(key, np.int64), bands.count)), pa.array(np.concatenate(found or [np.zeros(0, U64)]).view(np.int64))], names=["key", "h"])

    def doc_keys(batches: Batches) -> Batches:
        bands, short, bitmap = held.value
        for b in batches:
            out = []
            for row, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                ws = text_words(text.as_py())
                h = runs(ws)
                for width in short:
                    g = np.unique(runs(ws, width))
                    out.append((row, width, g[bitmap.has(marks(g, width, 0))]))
                near = {c: at for c in bands.classes if len(at := np.flatnonzero(bitmap.has(marks(h, WIDTH, c))))}
                if near:
                    out.append((row, WIDTH, np.unique(h[np.concatenate(list(near.values()))])))
                    out.append((row, 0, np.unique(np.concatenate(list(chain.from_iterable(bands.window_keys(h, at, c) for c, at in near.items()))))))
            size = [len(o[2]) for o in out]
            columns = [np.repeat(np.array([o[0] for o in out], np.int64), size), np.repeat(np.array([o[1] for o in out], np.int32), size), np.concatenate([o[2] for o in out] or [np.zeros(0, U64)]).view(np.int64)]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["row", "kind", "h"])

    keys = made.where(f"width = {WIDTH}").mapInArrow(freed(item_keys), "key long, h long")
    seen = durable(docs.select("row", "text").mapInArrow(freed(doc_keys), "row long, kind int, h long"), "document-keys")
    cand = seen.where("kind = 0").join(keys, "h").select("row", "key").distinct()
    hits = seen.where(f"kind = {WIDTH}").select("row", F.col("h").alias("g"))
    sizes = made.select("key", "item_id", "n")
    both = cand.join(one.select("key", "g"), "key").join(hits, ["row", "g"]).groupBy("row", "key").agg(F.count("*").alias("shared"))
    long = both.join(sizes, "key").where(100 * F.col("shared") >= percent * F.col("n")).select("row", "item_id", "shared", F.col("n").alias("item_shingles"))
    brief = seen.where(f"kind between 1 and {WIDTH - 1}").join(one.select("key", F.col("width").alias("kind"), F.col("g").alias("h")), ["kind", "h"]).join(sizes, "key")
    return long.unionByName(brief.select("row", "item_id", F.lit(1).cast("long").alias("shared"), F.col("n").alias("item_shingles")))


def _numbered(docs: DataFrame) -> DataFrame:
    """The rows with a number each, fixed by writing them."""
    return durable(docs.withColumn("_row", F.monotonically_increasing_id()), "numbered")


def contained_items(docs: DataFrame, items: DataFrame, percent: int = PERCENT, miss: float = MISS, most: int = HELD) -> DataFrame:
    """(doc_id, item_id, shared, item_shingles): a row for each document and item that it contains."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    index = _held(items, most, percent, miss)
    if index is None:
        rows = _numbered(rows)
        found = _by_table(rows.select(F.col("_row").alias("row"), "text"), items, percent, miss)
        return found.join(rows.select(F.col("_row").alias("row"), "doc_id"), "row").select("doc_id", "item_id", "shared", "item_shingles")
    held = docs.sparkSession.sparkContext.broadcast(index)

    def run(batches: Batches) -> Batches:
        for b in batches:
            got = [(d, *x) for d, t in zip(b.column(0).to_pylist(), b.column(1), strict=True) for x in held.value.contained(t.as_py())]
            cols = list(zip(*got, strict=True)) if got else [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "item_id", "shared", "item_shingles"])

    return rows.mapInArrow(freed(run), RESULT)


def keep_uncontaminated(docs: DataFrame, items: DataFrame, percent: int = PERCENT, miss: float = MISS, most: int = HELD) -> DataFrame:
    """The rows of ``docs`` that contain no item, unchanged."""
    index = _held(items, most, percent, miss)
    if index is None:
        rows = _numbered(docs)
        found = _by_table(rows.select(F.col("_row").alias("row"), F.col("text").cast("string").alias("text")), items, percent, miss)
        return rows.join(found.select(F.col("row").alias("_row")).distinct(), "_row", "left_anti").select(docs.columns)
    held, at = docs.sparkSession.sparkContext.broadcast(index), docs.columns.index("text")

    def run(batches: Batches) -> Batches:
        for b in batches:
            yield b.filter(pa.array([not held.value.contained(t.as_py()) for t in b.column(at)], pa.bool_()))

    return docs.mapInArrow(freed(run), docs.schema)


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contained_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
