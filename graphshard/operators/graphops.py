"""Graph operators around the partitioner (survey 2.12): subgraphs, neighbourhoods, triangles, cores."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphshard.plans.storage import drop_durable, durable


def induced_subgraph(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """Edges with both ends among ``ids(id)``."""
    for end in ("src", "dst"):
        edges = edges.join(ids.select(F.col("id").alias(end)), end, "left_semi")
    return edges


def neighbors(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, nbr) of the out-neighbours of ``ids(id)``."""
    return edges.join(ids.select(F.col("id").alias("src")), "src").select(F.col("src").alias("id"), F.col("dst").alias("nbr"))


def two_hop(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, nbr, paths): vertices two steps away from ``ids``, and by how many paths."""
    near = neighbors(edges, ids)
    return near.join(edges.select(F.col("src").alias("nbr"), F.col("dst").alias("far")), "nbr").where("id <> far").groupBy("id", F.col("far").alias("nbr")).agg(F.count("*").alias("paths"))


def undirected(edges: DataFrame) -> DataFrame:
    """(a, b) with a < b, once each."""
    return edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()


def triangle_count(edges: DataFrame) -> DataFrame:
    """One row: triangles of the undirected graph. Edges point from the end of lower degree, so that a hub pairs few neighbours."""
    e = undirected(edges)
    deg = e.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count("*").alias("d"))
    e = e.join(deg.select(F.col("id").alias("a"), F.col("d").alias("da")), "a").join(deg.select(F.col("id").alias("b"), F.col("d").alias("db")), "b")
    up = F.struct("da", "a") < F.struct("db", "b")
    e = durable(e.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("x"), F.when(up, F.col("b")).otherwise(F.col("a")).alias("y")), "pointed")
    wedge = e.alias("p").join(e.alias("q"), F.col("p.x") == F.col("q.x")).where("p.y < q.y").select(F.col("p.y").alias("a"), F.col("q.y").alias("b"))
    closed = e.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    return wedge.join(closed, ["a", "b"]).agg(F.count("*").alias("triangles"))


def kcore(edges: DataFrame, k: int) -> DataFrame:
    """(id, degree) of the vertices that remain when all of degree below ``k`` are taken off again and again."""
    e = durable(undirected(edges), "core")
    while True:
        deg = e.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count("*").alias("degree"))
        low = deg.where(F.col("degree") < k).select("id")
        if not low.limit(1).count():
            return deg
        left = durable(e.join(low.select(F.col("id").alias("a")), "a", "left_anti").join(low.select(F.col("id").alias("b")), "b", "left_anti"), "core")
        drop_durable(e)
        e = left
