"""Running totals and dense ranks over a whole table, without a global window.

Rows are range-partitioned and sorted; every partition adds up its own values; only the totals of partitions, one number
each, pass through the driver.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphshard.plans.storage import durable


def exclusive_sum(df: DataFrame, order: list[str], value: str, out: str) -> DataFrame:
    """Adds ``out``: the sum of ``value`` over all rows before this one in the given order (rows must differ in it)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, at = TaskContext.get().partitionId(), 0
        for b in batches:
            v = b.column(b.schema.names.index(value)).to_numpy().astype(np.int64)
            before = at + np.cumsum(v) - v
            at += int(v.sum())
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.full(len(v), part, np.int32)), pa.array(before)], names=[*b.schema.names, "__part", "__before"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    local = durable(df.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(run, f"{fields}, __part int, __before long"), "prefix")
    totals = sorted((r["__part"], r["t"]) for r in local.groupBy("__part").agg(F.sum(value).cast("long").alias("t")).collect())
    starts, at = [], 0
    for part, t in totals:
        starts.append((part, at))
        at += t
    offsets = df.sparkSession.createDataFrame(starts, "__part int, __start long")
    return local.join(F.broadcast(offsets), "__part").withColumn(out, F.col("__before") + F.col("__start")).drop("__part", "__before", "__start")


def dense_rank(keys: DataFrame, key: str, out: str = "id") -> DataFrame:
    """Distinct keys with their rank in binary order, from 0."""
    return exclusive_sum(keys.select(key).distinct().withColumn("__one", F.lit(1).cast("long")), [key], "__one", out).drop("__one")
