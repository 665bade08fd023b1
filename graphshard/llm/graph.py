"""Connected components of a link table, without collecting it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphshard.llm.common import drop_durable, durable


def components(links: DataFrame) -> DataFrame:
    """(id, component) for every end of ``links(a, b)``: the least id reachable.

    Each round takes the least label among a node and its neighbours (combined before the shuffle, so a hub costs one
    row a task) and then follows labels one step further; stars end after two rounds, chains after about the
    logarithm of their length. Tables are cut to storage after every round.
    """
    edges = durable(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "edges")
    labels = durable(edges.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("id"), F.least("a", "m").alias("component")), "labels")
    while True:
        near = edges.join(labels.select(F.col("id").alias("b"), "component"), "b").groupBy("a").agg(F.min("component").alias("m"))
        hooked = labels.join(near.select(F.col("a").alias("id"), "m"), "id", "left").select("id", F.col("component").alias("old"), F.least("component", F.coalesce("m", "component")).alias("component"))
        step = durable(hooked, "hooked")
        up = step.select(F.col("id").alias("component"), F.col("component").alias("root"))
        new = durable(step.join(up, "component", "left").select("id", "old", F.least(F.col("component"), F.coalesce("root", "component")).alias("component")), "labels")
        drop_durable(labels)
        drop_durable(step)
        moved = new.where("old <> component").limit(1).count()
        labels = new.select("id", "component")
        if not moved:
            drop_durable(edges)
            return labels
