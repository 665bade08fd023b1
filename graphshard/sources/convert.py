"""Edge lists in other formats, and flat CSR/CSC blocks as files (survey 2.8, S11)."""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

CSR = "block long, first_id long, ids array<long>, offsets array<long>, targets array<long>"


def read_edges(spark: SparkSession, path: str, form: str = "csv", **options) -> DataFrame:
    """(src, dst, weight) of an edge list: "csv" (``sep``), "json", "parquet" or "text" (white space, ``#`` comments). Rows without two numbers are left out."""
    schema = "src long, dst long, weight double"
    if form == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where("not trim(value) like '#%'").select(F.try_element_at(parts, F.lit(1)).alias("src"), F.try_element_at(parts, F.lit(2)).alias("dst"), F.try_element_at(parts, F.lit(3)).alias("weight"))
        rows = rows.select(*(F.expr(f"try_cast({c} as {t})").alias(c) for c, t in (("src", "long"), ("dst", "long"), ("weight", "double"))))
    else:
        rows = spark.read.schema(schema).options(**options).format(form).load(path)
        rows = rows.select(*(F.col(c) if c in rows.columns else F.lit(None).cast("double").alias(c) for c in ("src", "dst", "weight")))
    return rows.where("src is not null and dst is not null")


def edge_list_to_csr(edges: DataFrame, most: int = 1 << 20) -> DataFrame:
    """Flat blocks: the ids of a block, where each one's targets begin, and all targets in order. A block has at most ``most`` edges; a longer list is cut into
    blocks of one id each. Edges are sorted by range, so blocks ascend and none crosses a partition."""

    def run(batches):
        from pyspark import TaskContext

        part, number, held = TaskContext.get().partitionId(), 0, np.zeros((2, 0), np.int64)

        def block(rows: np.ndarray) -> pa.RecordBatch:
            ids, start = np.unique(rows[0], return_index=True)
            cells = [[part * (1 << 32) + number], [int(ids[0])], [ids.tolist()], [np.append(start, rows.shape[1]).tolist()], [rows[1].tolist()]]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cells, (pa.int64(), pa.int64(), *[pa.list_(pa.int64())] * 3), strict=True)], names=["block", "first_id", "ids", "offsets", "targets"])

        for b in batches:
            held = np.concatenate([held, np.stack([c.to_numpy() for c in b.columns])], axis=1)
            while held.shape[1] > most:
                yield block(held[:, :most])
                held, number = held[:, most:], number + 1
        if held.shape[1]:
            yield block(held)

    rows = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    return rows.repartitionByRange("src", "dst").sortWithinPartitions("src", "dst").mapInArrow(run, CSR)


def csr_to_edge_list(blocks: DataFrame) -> DataFrame:
    """(src, dst) of flat blocks, by native expressions."""
    spans = F.transform("ids", lambda x, i: F.struct(x.alias("src"), F.slice("targets", F.get("offsets", i) + 1, F.get("offsets", i + 1) - F.get("offsets", i)).alias("to")))
    return blocks.select(F.explode(spans).alias("s")).select("s.src", F.explode("s.to").alias("dst"))


def csr_to_csc(blocks: DataFrame, most: int = 1 << 20) -> DataFrame:
    """Blocks of incoming edges; ids are destinations and targets sources."""
    return edge_list_to_csr(csr_to_edge_list(blocks).select(F.col("dst").alias("src"), F.col("src").alias("dst")), most)


def write_binary(edges: list[tuple[int, int]], n: int, path: str) -> None:
    """A small graph as one binary file: n, m, n + 1 offsets and m targets, all little-endian 64-bit."""
    e = np.array(sorted(edges), "<i8").reshape(-1, 2)
    offsets = np.searchsorted(e[:, 0], np.arange(n + 1)).astype("<i8")
    with open(path, "wb") as f:
        f.write(struct.pack("<qq", n, len(e)) + offsets.tobytes() + e[:, 1].astype("<i8").tobytes())


class Slice(InputPartition):
    def __init__(self, a: int, b: int):
        super().__init__(None)
        self.a, self.b = a, b


class BinaryReader(DataSourceReader):
    """Readers take runs of near-equal numbers of edges and never split a vertex; the file must be where every executor can open it."""

    def __init__(self, path: str, readers: int):
        self.path, self.readers = path, readers

    def _maps(self) -> tuple[np.ndarray, np.ndarray]:
        n, m = struct.unpack("<qq", open(self.path, "rb").read(16))
        offsets = np.memmap(self.path, "<i8", "r", 16, (n + 1,))
        return offsets, np.memmap(self.path, "<i8", "r", 16 + 8 * (n + 1), (m,)) if m else np.zeros(0, "<i8")

    def partitions(self) -> list[InputPartition]:
        offsets, targets = self._maps()
        cuts = np.searchsorted(offsets[:-1], np.arange(1, self.readers) * -(-(len(targets) + 1) // self.readers))
        ends = [0, *cuts.tolist(), len(offsets) - 1]
        return [Slice(a, b) for a, b in zip(ends, ends[1:], strict=False)]

    def read(self, partition: Slice) -> Iterator[pa.RecordBatch]:
        offsets, targets = self._maps()
        at = np.asarray(offsets[partition.a : partition.b + 1])
        for a in range(0, len(at) - 1, 65536):
            now = at[a : a + 65537]
            src = np.repeat(np.arange(partition.a + a, partition.a + a + len(now) - 1), np.diff(now))
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(np.asarray(targets[now[0] : now[-1]]), pa.int64())], names=["src", "dst"])


class BinaryCsr(DataSource):
    """``spark.read.format("graphshard_csr").option("readers", k).load(path)``."""

    @classmethod
    def name(cls) -> str:
        return "graphshard_csr"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return BinaryReader(self.options["path"], int(self.options.get("readers", 1)))
