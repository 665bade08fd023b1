"""Directed graphs made of the given tables: edges(src, dst, mult, weight) without self-loops or repeats, dense ids."""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphshard.plans.prefix import dense_rank


class Graph(NamedTuple):
    edges: DataFrame
    n: int


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def merged(pairs: DataFrame, weight: str | None = None) -> DataFrame:
    """Counts equal pairs, drops self-loops; ``weight`` is a column to add up."""
    w = F.sum(weight).cast("double") if weight else F.lit(None).cast("double")
    return pairs.where("src <> dst").groupBy(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).agg(F.count("*").alias("mult"), w.alias("weight"))


def relabel(pairs: DataFrame) -> Graph:
    """Natural keys to dense ids by binary order."""
    pairs = pairs.where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("mult"))
    ids = dense_rank(pairs.select(F.explode(F.array("src", "dst")).alias("key")), "key")
    a, b = ids.select(F.col("key").alias("src"), F.col("id").alias("s")), ids.select(F.col("key").alias("dst"), F.col("id").alias("d"))
    return Graph(pairs.join(a, "src").join(b, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"), "mult", F.lit(None).cast("double").alias("weight")), ids.count())


def lexgraph(spark: SparkSession, sf_dir: str) -> Graph:
    t = F.filter(F.split("text", "[ \n]+"), lambda x: x != "")
    next_to = F.arrays_zip(F.slice("t", 1, F.size("t") - 1).alias("src"), F.slice("t", 2, F.size("t") - 1).alias("dst"))
    pairs = table(spark, sf_dir, "documents").select(t.alias("t")).where("size(t) > 1").select(F.explode(next_to).alias("p")).select("p.src", "p.dst")
    return relabel(pairs)


def copart(spark: SparkSession, sf_dir: str) -> Graph:
    li = table(spark, sf_dir, "lineitem")
    a = li.select("l_orderkey", F.col("l_linenumber").alias("x"), F.col("l_partkey").alias("src"))
    b = li.select("l_orderkey", F.col("l_linenumber").alias("y"), F.col("l_partkey").alias("dst"))
    edges = merged(a.join(b, "l_orderkey").where("x < y").select("src", "dst")).withColumn("mult", F.lit(1).cast("long"))
    return Graph(edges, table(spark, sf_dir, "part").count())


def buyer_part(spark: SparkSession, sf_dir: str) -> Graph:
    c = table(spark, sf_dir, "customer").count()
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("src"))
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", (F.col("l_partkey") + c).alias("dst"), "l_quantity")
    return Graph(merged(o.join(li, "l_orderkey"), "l_quantity"), c + table(spark, sf_dir, "part").count())


def part_supplier(spark: SparkSession, sf_dir: str) -> Graph:
    p = table(spark, sf_dir, "part").count()
    return Graph(merged(table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), (F.col("l_suppkey") + p).alias("dst"))), p + table(spark, sf_dir, "supplier").count())


def user_step(spark: SparkSession, sf_dir: str) -> Graph:
    """Each user's page of events follows the one before it in time. Days are sorted apart, and the last event of a day is followed by the first of
    the next day that has any, so only one row a day is in a window of the whole table."""
    ev = table(spark, sf_dir, "events").select(F.col("user_id").alias("src"), "ts", "event_id", F.to_date("ts").alias("day"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    order = F.struct("ts", "event_id")
    days = ev.groupBy("day").agg(F.max_by("src", order).alias("src"), F.min_by("src", order).alias("first"))
    across = days.select("src", F.lead("first").over(Window.orderBy("day")).alias("dst"))
    steps = ev.select("src", F.lead("src").over(w).alias("dst")).unionByName(across).where("dst is not null")
    n = int(table(spark, sf_dir, "events").agg(F.max("user_id")).first()[0] or 0) + 1
    return Graph(merged(steps.select("src", "dst")), n)


def host_link(spark: SparkSession, sf_dir: str) -> Graph:
    page = table(spark, sf_dir, "pages").select(F.regexp_extract("url", "://([^/]+)", 1).alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("dst"))
    return relabel(page)


def turn_chain(spark: SparkSession, sf_dir: str) -> Graph:
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    key = F.format_string("%012d-%06d", F.col("conv_id"), F.col("turn"))
    nxt = F.lead(key).over(Window.partitionBy("conv_id").orderBy("turn"))
    return relabel(c.select(key.alias("src"), nxt.alias("dst")).where("dst is not null"))


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("src"))
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    c = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("dst"))
    return Graph(merged(li.join(s, "l_suppkey").join(o, "l_orderkey").join(c, "c_custkey")), table(spark, sf_dir, "nation").count())


def kron(spark: SparkSession, scale: int, edge_factor: int = 16, seed: int = 1, quadrants: tuple[float, ...] = (0.57, 0.19, 0.19, 0.05)) -> Graph:
    """Recursive-matrix graph: one hashed choice of quadrant a level and edge; no random state."""
    a, b, c, _ = quadrants
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for level in range(scale):
        u = F.pmod(F.xxhash64("id", F.lit(level), F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), 1).otherwise(0)
    return Graph(merged(spark.range(edge_factor << scale).select(src.alias("src"), dst.alias("dst"))), 1 << scale)


FIXTURES = {f.__name__: f for f in (lexgraph, copart, buyer_part, part_supplier, user_step, host_link, turn_chain, trade)}
