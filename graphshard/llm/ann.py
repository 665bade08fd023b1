"""Approximate nearest neighbours by a permutation index.

Pivots are vectors of a bounded sample (the ``SAMPLE`` least hashes of ids). A vector is represented by its ``PREFIX`` nearest pivots in order and posted,
with the pivot's rank, in the inverted file of each. For a query the posting lists of its own pivots give, in one pass, every vector's footrule distance (a
pivot missing from a prefix counts as ranked last). Vectors within a distance that keeps ``KEEP`` of the true neighbours on the sample are reranked
by the exact inner product in double precision; where fewer than k are that near, the k nearest by footrule are. No number of candidates is capped.

A list holds ``PREFIX / PIVOTS`` of the vectors on average, so a query visits ``PREFIX ** 2 / PIVOTS`` postings a vector. The index - prefixes beside their
vectors - is written once; every ``SEGMENT`` vectors of a partition make one set of posting lists, which answers all queries of a block of ``BLOCK`` and sends k rows
a query on; a window merges them. Distance ties go to the smaller id.

Vectors that are null, zero, of another length than most, or hold null or non-finite components take no part. Rows that repeat an id are candidates each, but never of a query with that id.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphshard.llm.common import Batches, durable, freed, table

PIVOTS, PREFIX, SAMPLE, PROBES, KEEP, BLOCK, SEGMENT = 1024, 64, 8_000, 300, 0.95, 20_000, 32_768
INDEX = "vec_id long, v array<double>, prefix binary"
RESULT = "query_id long, vec_id long, score double"


def usable(vectors: DataFrame, column: str = "embedding") -> DataFrame:
    """(vec_id, v) of the rows that can take part, components as doubles."""
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col(column).cast("array<double>").alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    most = v.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    dim = most[0]["d"] if most else 0
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return v.where((F.size("v") == dim) & fine & F.exists("v", lambda x: x != 0))


def _matrix(col: pa.Array) -> np.ndarray:
    flat = col.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(len(col), -1) if len(col) else np.zeros((0, 1))


def prefixes(x: np.ndarray, pivots: np.ndarray, most: int) -> np.ndarray:
    """The nearest pivots of each row in order; ties go to the lower pivot."""
    out = np.empty((len(x), most), np.int16)
    for a in range(0, len(x), 1024):
        far = -(x[a : a + 1024] @ pivots.T)
        if most < far.shape[1]:  # all pivots as near as the last one that counts, then the exact order among them
            edge = np.partition(far, most - 1, axis=1)[:, most - 1 : most]
            far = np.where(far <= edge, far, np.inf)
        out[a : a + 1024] = np.argsort(far, axis=1, kind="stable")[:, :most]
    return out


class Segment:
    """Inverted files over some vectors and their prefixes."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, pre: np.ndarray, pivots: int):
        self.ids, self.x, self.most = ids, x, pre.shape[1]
        order = np.argsort(pre, axis=None, kind="stable")
        self.cuts = np.searchsorted(pre.ravel()[order], np.arange(pivots + 1))
        self.rows = (order // self.most).astype(np.int32)
        self.room = (self.most - order % self.most).astype(np.int16)

    def closeness(self, prefix: np.ndarray) -> np.ndarray:
        """For every row, how far half its footrule distance lies below the greatest possible."""
        at = [slice(self.cuts[p], self.cuts[p + 1]) for p in prefix.tolist()]
        rows = np.concatenate([self.rows[s] for s in at])
        gain = np.concatenate([np.minimum(self.room[s], self.most - a) for a, s in enumerate(at)])
        return np.bincount(rows, gain, len(self.ids)).astype(np.int32)

    def search(self, qid: int, q: np.ndarray, prefix: np.ndarray, least: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        s = self.closeness(prefix)
        s[self.ids == qid] = -1
        near = np.flatnonzero(s >= least)
        if len(near) < k:
            own = np.flatnonzero(s >= 0)
            near = own[np.argsort(-s[own], kind="stable")[:k]] if len(own) > k else own
        score = (self.x[near] * q).sum(axis=1)
        if len(near) > 4 * k:
            last = np.partition(score, len(score) - k)[len(score) - k]
            near, score = near[score >= last], score[score >= last]
        best = np.lexsort((self.ids[near], -score))[:k]
        return self.ids[near][best], score[best]


def fit(v: DataFrame, k: int, pivots: int = PIVOTS, most: int = PREFIX, keep: float = KEEP) -> tuple[np.ndarray, int]:
    """Pivots, and the least closeness worth reranking."""
    rows = v.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).collect()  # bounded
    if not rows:
        return np.zeros((0, 1)), 0
    x = np.array([r["v"] for r in rows], np.float64)
    ids = np.arange(len(x))
    chosen = x[:pivots]
    pre = prefixes(x, chosen, min(most, len(chosen)))
    seg = Segment(ids, x, pre, len(chosen))
    got = []
    for i in ids[-PROBES:].tolist():
        score = (x * x[i]).sum(axis=1)
        score[i] = -math.inf
        true = np.argsort(-score, kind="stable")[: min(k, len(x) - 1)]
        got.append(seg.closeness(pre[i])[true])
    got = np.concatenate(got)
    return chosen, int(np.quantile(got, 1 - keep, method="lower")) if len(got) else 0


def indexed(v: DataFrame, pivots: np.ndarray, most: int) -> DataFrame:
    """The index as a table: every vector with its prefix."""
    held = v.sparkSession.sparkContext.broadcast(pivots)

    def run(batches: Batches) -> Batches:
        for b in batches:
            pre = prefixes(_matrix(b.column(1)), held.value, most)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([p.tobytes() for p in pre], pa.binary())], names=["vec_id", "v", "prefix"])

    out = durable(v.mapInArrow(freed(run), INDEX), "permutations")
    held.unpersist()
    return out


def _segments(batches: Batches, pivots: int) -> Iterator[Segment]:
    held: list[pa.RecordBatch] = []
    size = 0

    def made() -> Segment:
        t = pa.Table.from_batches(held).combine_chunks()
        pre = np.frombuffer(b"".join(t.column("prefix").to_pylist()), np.int16).reshape(t.num_rows, -1)
        return Segment(t.column("vec_id").to_numpy(), _matrix(t.column("v").combine_chunks()), pre, pivots)

    for b in batches:
        if b.num_rows:
            held.append(b)
            size += b.num_rows
        if size >= SEGMENT:
            yield made()
            held, size = [], 0
    if held:
        yield made()


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20) -> DataFrame:
    """(query_id, rank, vec_id, score): the k rows of ``vectors`` with the greatest inner product found for each row of ``queries``."""
    spark = vectors.sparkSession
    v, q = usable(vectors), usable(queries)
    pivots, least = fit(v, k)
    most = min(PREFIX, len(pivots))
    out = spark.createDataFrame([], RESULT)
    if len(pivots):
        index = indexed(v, pivots, most)
        blocks = max(1, math.ceil(q.count() / BLOCK))
        for i in range(blocks):
            block = (q.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == i) if blocks > 1 else q).collect()
            qx = np.array([r["v"] for r in block], np.float64).reshape(len(block), -1)
            qx = qx if qx.shape[1] == pivots.shape[1] else np.zeros((0, pivots.shape[1]))
            held = spark.sparkContext.broadcast((len(pivots), np.array([r["vec_id"] for r in block], np.int64)[: len(qx)], qx, prefixes(qx, pivots, most)))

            def run(batches: Batches, held=held) -> Batches:
                pivots, qids, qv, pre = held.value
                for seg in _segments(batches, pivots):
                    for a in range(0, len(qids), 500):
                        found = [seg.search(int(qids[j]), qv[j], pre[j], least, k) for j in range(a, min(a + 500, len(qids)))]
                        who = np.repeat(qids[a : a + 500], [len(f[0]) for f in found])
                        yield pa.RecordBatch.from_arrays([pa.array(who), pa.array(np.concatenate([f[0] for f in found])), pa.array(np.concatenate([f[1] for f in found]))], names=["query_id", "vec_id", "score"])

            out = out.unionByName(index.mapInArrow(freed(run), RESULT))
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return out.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op9_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = table(spark, sf_dir, "embeddings")
    return nearest(v, v.where("vec_id % 20 = 0"))
