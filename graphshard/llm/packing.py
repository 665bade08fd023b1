"""Bounded-space online packing of token sequences.

Every partition keeps ``open_windows`` unfinished windows. A document's tokens are cut into whole windows and a rest;
the rest goes into the open window it fits best. When it fits in none, the fullest window is emitted - topped up with
the head of the rest when its gap is worth a cut (``cut_gap``) - and a new one opened. What is still open at the end
of a partition is merged with the leftovers of other partitions, group by group, best fit decreasing.

Nulls and empty texts: a document always has at least its end-of-document id, so it always has one piece.
Repeated rows are packed once each. An empty table gives an empty result. Further columns are ignored.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm import tokens
from graphshard.llm.common import durable, freed, table

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
LIMIT, OPEN, CUT_GAP, MERGE = 4096, 64, 64, 8
#: A partition numbers its own windows; leftovers merged later are numbered from here on.
_BLOCK = 1 << 33
_MERGED = 1 << 62


class Bins:
    """Open windows by free space: a sorted list of (free, number) and what each holds."""

    def __init__(self, limit: int, most: int):
        self.limit, self.most, self.order, self.held = limit, most, [], {}

    def best_fit(self, need: int) -> int | None:
        at = bisect.bisect_left(self.order, (need, -1))
        return self.order[at][1] if at < len(self.order) else None

    def free(self, n: int) -> int:
        return self.limit - sum(p[2] for p in self.held[n])

    def put(self, n: int, piece: tuple) -> None:
        old = self.free(n)
        i = bisect.bisect_left(self.order, (old, n))
        del self.order[i]
        self.held[n].append(piece)
        bisect.insort(self.order, (old - piece[2], n))

    def open(self, n: int) -> None:
        self.held[n] = []
        bisect.insort(self.order, (self.limit, n))

    def take(self, n: int) -> list[tuple]:
        self.order.remove((self.free(n), n))
        return self.held.pop(n)


def _rows(sequence: int, pieces: list[tuple], out: list[tuple]) -> None:
    at = 0
    for p in pieces:
        out.append((*p[:5], sequence, at))
        at += p[2]


def _batch(rows: list[tuple], done: bool) -> pa.RecordBatch:
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 7
    arrays = [pa.array(c, pa.int64()) for c in cols] + [pa.array([done] * len(rows), pa.bool_())]
    return pa.RecordBatch.from_arrays(arrays, names=[*names, "done"])


def pack_partition(batches: Iterator[pa.RecordBatch], part: int, limit: int, most: int, cut_gap: int, tokenizer: str, end_id: int) -> Iterator[pa.RecordBatch]:
    bins, n, base = Bins(limit, most), 0, part * _BLOCK
    encode = tokens.encoder(tokenizer)
    end = end_id.to_bytes(4, "little")
    for b in batches:
        out: list[tuple] = []
        for doc, ids in zip(b.column(0).to_pylist(), encode(b.column(1)), strict=True):
            raw = ids + end
            size, view, at = len(raw) // 4, memoryview(raw), 0

            def piece(start: int, length: int) -> tuple:
                return (doc, start, length, zlib.crc32(view[4 * start : 4 * (start + length)]), size)  # noqa: B023

            while size - at >= limit:
                _rows(base + n, [piece(at, limit)], out)
                n, at = n + 1, at + limit
            while at < size:
                need = size - at
                if (into := bins.best_fit(need)) is None and len(bins.order) >= most:
                    free, fullest = bins.order[0]
                    if free >= cut_gap:
                        bins.put(fullest, piece(at, free))
                        at += free
                    _rows(base + fullest, bins.take(fullest), out)
                    continue
                if into is None:
                    bins.open(into := n)
                    n += 1
                bins.put(into, piece(at, need))
                at = size
                if bins.free(into) == 0:
                    _rows(base + into, bins.take(into), out)
        yield _batch(out, True)
    out = []
    for k in list(bins.held):
        _rows(base + k, bins.take(k), out)
    yield _batch(out, False)


def merge_leftovers(pdf, limit: int):
    """Best fit decreasing over the pieces that a group of partitions left open."""
    group = int(pdf["grp"].iloc[0]) if len(pdf) else 0
    rows = pdf[["doc_id", "start", "length", "ids_crc32", "doc_tokens"]]
    rows = rows.sort_values(["length", "doc_id", "start"], ascending=[False, True, True], na_position="last")
    bins, n, out = Bins(limit, 0), 0, []
    null = rows["doc_id"].isna().tolist()
    for p, no_id in zip(rows.itertuples(index=False, name=None), null, strict=True):
        p = (None if no_id else int(p[0]), *map(int, p[1:]))
        if (into := bins.best_fit(p[2])) is None:
            bins.open(into := n)
            n += 1
        bins.put(into, p)
    for k in list(bins.held):
        _rows(_MERGED + group * _BLOCK + k, bins.take(k), out)
    return type(pdf)(out, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]).astype({"doc_id": "Int64"})


def pack(docs: DataFrame, limit: int = LIMIT, open_windows: int = OPEN, cut_gap: int = CUT_GAP, merge_parts: int = MERGE, tokenizer: str = tokens.WORD_BPE, end_id: int = 2) -> DataFrame:
    """Packs documents into windows of ``limit`` ids; one row per piece.

    A partition holds at most ``open_windows`` windows; a merge task gets the leftovers of ``merge_parts``
    partitions, at most ``merge_parts * open_windows * limit`` ids' worth of pieces whatever the input's size.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        yield from pack_partition(batches, TaskContext.get().partitionId(), limit, open_windows, cut_gap, tokenizer, end_id)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    placed = durable(rows.mapInArrow(freed(run), f"{PIECES}, done boolean"), "packing")
    left = placed.where("not done").withColumn("grp", F.expr(f"cast(shiftright(sequence_id, 33) div {merge_parts} as int)"))
    merged = left.groupBy("grp").applyInPandas(lambda pdf: merge_leftovers(pdf, limit), PIECES)
    return placed.where("done").drop("done").unionByName(merged)


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
