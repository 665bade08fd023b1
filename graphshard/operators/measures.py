"""What a placement costs: replication, balance, cut, the bytes and messages its phases would send, and checks of its shape (survey items Q1-Q12, Q17, Q18, Q20)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphshard.functions.rules import Grid
from graphshard.plans.partition import Placed, Profile, edge_counts, mirror_requests, proxies, requested


def graph_properties(p: Profile) -> DataFrame:
    return p.vertices.agg(F.count("*").alias("n"), F.sum("out_deg").cast("long").alias("m"), F.max("out_deg").alias("max_out"), F.max("in_deg").alias("max_in")).withColumn("avg_deg", F.round(F.col("m") / F.col("n"), 6))


def shard_sizes(x: Placed) -> DataFrame:
    """(shard, edges, proxies, masters) of all k shards, empty ones too. Edges of a shard are the outgoing edges of its proxies, so one pass gives all three."""
    k = x.edge_owner.sparkSession.range(x.totals.k).select(F.col("id").cast("int").alias("shard"))
    v = proxies(x).groupBy("shard").agg(F.sum("local_out").alias("edges"), F.count("*").alias("proxies"), F.sum(F.col("is_master").cast("long")).alias("masters"))
    return k.join(v, "shard", "left").na.fill(0).select("shard", "edges", "proxies", "masters")


def quality(x: Placed) -> DataFrame:
    """One row: replication factor, node and edge balance, share of edges whose ends have different masters, moved edges."""
    s = shard_sizes(x).agg((F.sum("proxies") / x.totals.n).alias("replication"), (F.max("proxies") / F.avg("proxies")).alias("node_balance"), (F.max("edges") / F.avg("edges")).alias("edge_balance"))
    c = x.edge_owner.agg(F.avg((F.col("m_src") != F.col("m_dst")).cast("double")).alias("cut"), F.avg((F.col("owner") != F.col("reader")).cast("double")).alias("moved"))
    return s.crossJoin(c).select(*(F.round(n, 6).alias(n) for n in ("replication", "node_balance", "edge_balance", "cut", "moved")))  # one row each


def master_balance(x: Placed) -> DataFrame:
    """Most masters of a shard over their mean."""
    s = shard_sizes(x)
    return s.agg(F.round(F.max("masters") / F.avg("masters"), 6).alias("master_balance"))


def mirror_histogram(x: Placed) -> DataFrame:
    """(mirrors, vertices): how many vertices have so many mirrors (Q5)."""
    return proxies(x).groupBy("id").agg((F.count("*") - 1).alias("mirrors")).groupBy("mirrors").agg(F.count("*").alias("vertices"))


def mirrors_by_shard(x: Placed) -> DataFrame:
    return proxies(x).groupBy("shard").agg(F.count_if(~F.col("is_master")).alias("mirrors"))


def violations(x: Placed, shape: str, threshold: int = 1000, out_deg: DataFrame | None = None) -> DataFrame:
    """Rows that break a class of partitions (Q6): "edge_cut" - an edge away from its source's master; "hybrid" - the same for sources that are not hubs;
    "grid" - an edge outside its source's grid row or its destination's grid column."""
    e = x.edge_owner
    if shape == "edge_cut":
        return e.where("owner <> m_src").select("src", "dst", "owner")
    if shape == "hybrid":
        return e.join(out_deg.where(F.col("out_deg") <= threshold).select(F.col("id").alias("src")), "src", "left_semi").where("owner <> m_src").select("src", "dst", "owner")
    if shape == "grid":
        cols = Grid.auto(x.totals.k).cols
        return e.where((F.floor(F.col("owner") / cols) != F.floor(F.col("m_src") / cols)) | (F.col("owner") % cols != F.col("m_dst") % cols)).select("src", "dst", "owner")
    raise ValueError(f"no such class of partitions: {shape}")


def traffic(x: Placed, buffers: tuple[int, ...] = (0, 8 << 20), width: int = 8, silent: bool = False) -> DataFrame:
    """(reader, shard, assign_bytes, build_bytes, messages by buffer size) of every pair of different shards.

    Counts are a number a source that the reader holds, without ids, or one byte for nothing; mirror requests are ids;
    edges travel as a source id with its destinations. ``silent``: the policy is known to need no exchange.
    """
    spark, k = x.edge_owner.sparkSession, x.totals.k
    pairs = spark.range(k * k).select(F.floor(F.col("id") / k).cast("int").alias("reader"), (F.col("id") % k).cast("int").alias("shard")).where("reader <> shard")
    c = edge_counts(x).where("reader <> shard")
    sent = c.groupBy("reader", "shard").agg(F.sum(width + width * F.col("cnt")).alias("build_bytes"), F.count("*").alias("records"))
    asked = mirror_requests(x).where("reader <> shard").groupBy("reader", "shard").agg(F.count("*").alias("mirrors"))
    nodes = x.edge_owner.select("reader", "src").distinct().groupBy("reader").agg(F.count("*").alias("sources"))
    t = pairs.join(sent, ["reader", "shard"], "left").join(asked, ["reader", "shard"], "left").join(nodes, "reader", "left").na.fill(0)
    counts = F.when(F.col("records") > 0, width * F.col("sources")).otherwise(1)
    mirrors = F.when(F.col("mirrors") > 0, width * F.col("mirrors")).otherwise(1)
    out = [(F.lit(0) if silent else counts + mirrors).cast("long").alias("assign_bytes"), F.col("build_bytes").cast("long").alias("build_bytes")]
    out += [(F.col("records") if b == 0 else F.ceil(F.col("build_bytes") / b)).cast("long").alias(f"messages_{b}") for b in buffers]
    return t.select("reader", "shard", *out)


def traffic_totals(x: Placed, buffers: tuple[int, ...], **options) -> DataFrame:
    """One row: bytes of both phases and messages by buffer size."""
    t = traffic(x, buffers, **options)
    return t.agg(*(F.sum(c).cast("long").alias(c) for c in t.columns if c not in ("reader", "shard")))


def master_requests(p: Profile, x: Placed) -> DataFrame:
    """(reader, requests): masters that each reader must be told (Q12)."""
    return requested(p, x).groupBy("reader").agg(F.count("*").alias("requests"))


def partners(x: Placed) -> DataFrame:
    """Shards that each reader sends edges to."""
    return x.edge_owner.where("owner <> reader").groupBy("reader").agg(F.count_distinct("owner").alias("partners"))


def peers(x: Placed) -> DataFrame:
    """(shard, peers): other shards with which a shard shares a vertex as master or mirror (Q10)."""
    m = proxies(x).where("not is_master").select("shard", "id").join(x.masters.select("id", F.col("shard").alias("home")), "id").select("shard", "home").distinct()
    both = m.unionByName(m.select(F.col("home").alias("shard"), F.col("shard").alias("home")))
    return both.groupBy("shard").agg(F.count_distinct("home").alias("peers"))


def sync_volume(x: Placed) -> DataFrame:
    """Values a full superstep moves: mirrors with incoming edges report, mirrors with outgoing edges are refreshed."""
    m = proxies(x).where("not is_master")
    return m.agg(F.count_if(F.col("local_in") > 0).alias("reduce"), F.count_if(F.col("local_out") > 0).alias("refresh"))


def compare(a: Placed, b: Placed) -> DataFrame:
    """One row: edges, and how many of them, and of masters, two placements put on different shards."""
    e = a.edge_owner.select("src", "dst", "owner").join(b.edge_owner.select("src", "dst", F.col("owner").alias("other")), ["src", "dst"], "full")
    v = a.masters.join(b.masters.select("id", F.col("shard").alias("other")), "id", "full")
    edges = e.agg(F.count("*").alias("edges"), F.count_if(~F.col("owner").eqNullSafe(F.col("other"))).alias("edges_moved"))
    return edges.crossJoin(v.agg(F.count_if(~F.col("shard").eqNullSafe(F.col("other"))).alias("masters_moved")))  # one row each
