"""What the corpus operators share: reading, words, shingle hashes, and giving memory back between tasks.

Words are defined on bytes: ASCII letters are lower-cased and words are maximal runs of anything
but space and 0x09-0x0D, so that Python, the JVM and SQL agree on them in every language.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.plans.storage import drop_durable, durable, shared_dir  # noqa: F401

U64 = np.uint64
_ODD = U64(0x9E3779B97F4A7C15)
_M1, _M2 = U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB)
#: Entries a worker keeps of any word cache before it starts afresh.
CACHE_WORDS = 100_000

Batches = Iterator[pa.RecordBatch]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Caches of this worker that ``release`` empties.
_CACHES: list[dict] = []


def remembered(cache: dict) -> dict:
    """Registers a cache that a worker holds only while a partition lasts."""
    _CACHES.append(cache)
    return cache


def release() -> None:
    """Empties the caches and gives freed memory back to the system: workers are reused, and what one stage leaves the next one pays for."""
    for c in _CACHES:
        c.clear()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # only glibc has it
        pass


def freed(run: Callable[[Batches], Batches]) -> Callable[[Batches], Batches]:
    """A partition function that releases its worker's caches when the partition ends."""

    def work(batches: Batches) -> Batches:
        try:
            yield from run(batches)
        finally:
            release()

    return work


class HashIndex:
    """Positions of 64-bit hashes in a sorted array without repeats."""

    def __init__(self, hashes: np.ndarray):
        self.hashes = hashes

    def find(self, wanted: np.ndarray) -> np.ndarray:
        """The position of each wanted hash, -1 where it is not there."""
        if not len(self.hashes):
            return np.full(len(wanted), -1)
        at = np.minimum(np.searchsorted(self.hashes, wanted), len(self.hashes) - 1)
        return np.where(self.hashes[at] == wanted, at, -1)


def hashes_of(items: Iterable[bytes | str]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, items), U64)


class IdFilter:
    """A bitmap of hashed ids of fixed size: tells rows that are surely not among them without a join or a shuffle.

    It is gathered by a bitwise sum over at most ``2 ** (MOST - 6)`` words, so what reaches the driver is bounded; beyond that it
    only lets more rows through, and what it lets through is still to be joined exactly.
    """

    LEAST, MOST = 16, 26

    def __init__(self, ids: DataFrame, column: str):
        ids = ids.select(F.col(column).cast("long").alias("id")).where("id is not null")
        self.bits = min(self.MOST, max(self.LEAST, (16 * ids.count()).bit_length()))
        slot = self._slot(F.col("id"))
        one = F.expr("shiftleft(1L, cast(slot & 63 as int))")
        got = ids.select(slot.alias("slot")).groupBy(F.shiftright("slot", 6).alias("w")).agg(F.bit_or(one).alias("x")).toArrow()
        words = np.zeros(1 << (self.bits - 6), np.int64)
        words[got.column("w").to_numpy()] = got.column("x").to_numpy()
        self.flags = ids.sparkSession.sparkContext.broadcast(words.view(np.uint8))

    def _slot(self, c: Column) -> Column:
        return F.pmod(F.xxhash64(c), F.lit(1 << self.bits).cast("long"))

    def rows(self, df: DataFrame, column: str, inside: bool) -> DataFrame:
        """The rows whose id may be among the ids (inside) or surely is not; rows with a null id count as surely not."""
        held = self.flags

        def among(slot: pa.Array) -> pa.Array:
            s = slot.to_numpy(zero_copy_only=False)
            at = np.maximum(s, 0)
            return pa.array((s >= 0) & ((held.value[at >> 3] >> (at & 7).astype(np.uint8)) & 1).astype(bool))

        key = df[column].cast("long")
        hit = F.arrow_udf(among, "boolean")(F.when(key.isNull(), F.lit(-1).cast("long")).otherwise(self._slot(key)))  # only the slot leaves the JVM
        return df.where(hit if inside else ~hit)


def remainder(doc_id: str | Column, mod: int = 5) -> Column:
    """crc32 of the id as text, modulo ``mod``; a null id counts as the empty text."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return (F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary")) % mod).cast("int")


def words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply), element by element."""
    x = (x ^ (x >> U64(30))) * _M1
    x = (x ^ (x >> U64(27))) * _M2
    return x ^ (x >> U64(31))


class WordHashes(dict):
    """word -> 64-bit hash, computed once per word while the cache holds it."""

    def __missing__(self, w: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        h = self[w] = xxhash.xxh3_64_intdigest(w)
        return h


_HASHES = remembered(WordHashes())


def word_hashes(ws: list[bytes]) -> np.ndarray:
    return np.fromiter(map(_HASHES.__getitem__, ws), U64, len(ws))


def shingle_hashes(h: np.ndarray, width: int) -> np.ndarray:
    """One 64-bit hash per run of ``width`` words, in order. Fewer words than that: one hash of the whole sequence."""
    if not len(h):
        return h
    w = min(width, len(h))
    n = len(h) - w + 1
    with np.errstate(over="ignore"):
        acc = h[:n].copy()
        for j in range(1, w):
            acc = mix(acc) * _ODD + h[j : j + n]
        return mix(acc + U64(w) * _M1)


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """The distinct shingle hashes of a text, sorted."""
    return np.unique(shingle_hashes(word_hashes(words(text)), width))


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted arrays without repeats."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.searchsorted(b, a)
    at[at == len(b)] = len(b) - 1
    return int((b[at] == a).sum())
