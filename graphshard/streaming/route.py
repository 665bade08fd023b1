"""Edges as a stream (survey 2.13): a policy without history places each edge as it comes; with history, a micro-batch is a round."""

from __future__ import annotations

import json

import numpy as np
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphshard.functions.catalog import policy as named
from graphshard.functions.rules import Edge, MasterRule, Totals
from graphshard.operators.rounds import _NEAR, _ROWS, _VERTEX, _VOTE, _kernel_pass


def route_edges(stream: DataFrame, masters: DataFrame, policy: str, totals: Totals, threshold: int = 1000) -> DataFrame:
    """Adds ``owner`` to streaming (src, dst): two stream-static joins with masters(id, shard, out_deg)."""
    a = masters.select(F.col("id").alias("src"), F.col("shard").alias("m_src"), "out_deg")
    b = masters.select(F.col("id").alias("dst"), F.col("shard").alias("m_dst"))
    e = stream.join(a, "src").join(b, "dst")
    owner = named(policy).edge.expr(Edge(*(F.col(c) for c in Edge._fields)), totals, threshold)
    return e.withColumn("owner", owner.cast("int")).drop("m_src", "m_dst", "out_deg")


def windowed_load(routed: DataFrame, every: str = "1 hour", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """Edges per shard and time window, tumbling or sliding; ``split_late`` keeps what comes after the watermark."""
    window = F.window("ts", every, slide) if slide else F.window("ts", every)
    return routed.withWatermark("ts", late).groupBy(window, "owner").agg(F.count("*").alias("edges"))


def session_load(routed: DataFrame, gap: str = "5 minutes", late: str = "10 minutes") -> DataFrame:
    """Edges per shard and session: edges with gaps below ``gap``."""
    return routed.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "owner").agg(F.count("*").alias("edges"))


def first_edges(stream: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Each (src, dst) once while the watermark remembers it."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def followed(first: DataFrame, then: DataFrame, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """(src, dst, ts) edges from an event of ``first(key, src, ts)`` to a later one of ``then(key, dst, ts)`` with the same key, at most ``within`` apart."""
    a = first.withWatermark("ts", late).alias("a")
    b = then.withWatermark("ts", late).alias("b")
    on = F.expr(f"a.key = b.key and b.ts >= a.ts and b.ts <= a.ts + interval {within}")
    return a.join(b, on).select("a.src", "b.dst", F.col("b.ts").alias("ts"))


def _last(spark, path: str, batch: int) -> str | None:
    """The newest value written before a batch: what a batch writes is named by its number, so that a repeated batch overwrites its own."""
    try:
        rows = spark.read.schema("batch long, value string").parquet(path).where(F.col("batch") < batch).orderBy(F.desc("batch")).limit(1).collect()
    except AnalysisException as e:
        if e.getCondition() != "PATH_NOT_FOUND":  # nothing was written yet
            raise
        return None
    return rows[0]["value"] if rows else None


def _note(spark, path: str, batch: int, value: str) -> None:
    spark.createDataFrame([(batch, value)], "batch long, value string").coalesce(1).write.mode("overwrite").parquet(f"{path}/at={batch}")


def split_late(stream: DataFrame, path: str, late_seconds: int, checkpoint: str):
    """Writes a stream with ``ts`` to ``path/on_time`` and, what is older than the newest time of earlier batches less ``late_seconds``, to ``path/late``: nothing
    is lost, and late edges can be counted. A restarted query goes on where it stopped. Returns the query."""

    def work(batch: DataFrame, n: int) -> None:
        spark = batch.sparkSession
        before = _last(spark, f"{path}/newest", n)
        edge = float("-inf") if before is None else float(before) - late_seconds
        stamp = F.unix_micros("ts") / 1e6
        for name, rows in (("on_time", batch.where(stamp >= edge)), ("late", batch.where(stamp < edge))):
            rows.write.mode("overwrite").parquet(f"{path}/{name}/batch={n}")
        top = batch.agg(F.max(stamp)).first()[0]
        known = [float(x) for x in (before, top) if x is not None]
        if known:
            _note(spark, f"{path}/newest", n, str(max(known)))

    return stream.writeStream.foreachBatch(work).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def route_by_history(stream: DataFrame, rule: MasterRule, totals: Totals, path: str, checkpoint: str):
    """Masters for a stream of (id, out_deg, nbrs) rows by a rule with history: a micro-batch is a round of a single reader, which works by id.

    Masters go to ``path/masters/batch=n``, the state after each batch to ``path/state``; a repeated batch overwrites its own. Returns the query.
    """
    fields, k = list(rule.state.fields), totals.k

    def work(batch: DataFrame, n: int) -> None:
        spark = batch.sparkSession
        before = _last(spark, f"{path}/state", n)
        flat = np.array(json.loads(before)) if before else np.zeros(k * len(fields))
        state = dict(zip(fields, np.split(flat, len(fields)), strict=True))
        rows = batch.select(F.lit(0).alias("reader"), "id", F.lit(_VERTEX).alias("kind"), F.col("out_deg").cast("long").alias("x"), F.lit(None).cast("long").alias("y"))
        near = batch.select("id", F.explode("nbrs").alias("dst"))
        own = near.join(batch.select(F.col("id").alias("dst")), "dst", "left_semi").where("dst < id")
        rows = rows.unionByName(own.select(F.lit(0).alias("reader"), "id", F.lit(_NEAR).alias("kind"), F.col("dst").alias("x"), F.lit(None).cast("long").alias("y")))
        if before:
            done = spark.read.schema(f"{_ROWS}, batch long").parquet(f"{path}/masters").where(F.col("batch") < n).where("id is not null")
            votes = near.join(done.select(F.col("id").alias("dst"), "shard"), "dst").groupBy("id", "shard").agg(F.count("*").alias("y"))
            rows = rows.unionByName(votes.select(F.lit(0).alias("reader"), "id", F.lit(_VOTE).alias("kind"), F.col("shard").cast("long").alias("x"), "y"))
        held = spark.sparkContext.broadcast(state)  # a few numbers a shard
        placed = rows.coalesce(1).sortWithinPartitions("reader", "id", "kind", "x").mapInArrow(_kernel_pass(rule.kernel(totals), held, k, fields, False), _ROWS)
        placed.write.mode("overwrite").parquet(f"{path}/masters/batch={n}")
        end = spark.read.schema(_ROWS).parquet(f"{path}/masters/batch={n}").where("id is null").collect()
        _note(spark, f"{path}/state", n, json.dumps(end[0]["state"] if end else flat.tolist()))

    return stream.writeStream.foreachBatch(work).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
