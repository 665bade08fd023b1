"""Offline baselines, which see the whole graph several times (survey items B1-B3, B6, B7, B9)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphshard.functions.rules import BlockNodes, HashNodes, Totals, Vertex
from graphshard.plans.partition import Profile
from graphshard.plans.prefix import exclusive_sum
from graphshard.plans.storage import drop_durable, durable


def _neighbours(p: Profile) -> DataFrame:
    """(a, b, w) in both directions, weights added up."""
    e = p.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), "mult")
    return e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b"), "mult")).groupBy("a", "b").agg(F.sum("mult").alias("w"))


def _pass(near: DataFrame, label: DataFrame, size: DataFrame, turn: int, room: int | None, cost: Column, held: DataFrame | None) -> DataFrame:
    """One pass: moves to the neighbours' commonest label, the better gains first, while the target has room. A prefix sum over (target, gain) does the ranking."""
    votes = near.join(label.select(F.col("id").alias("b"), "shard"), "b").groupBy(F.col("a").alias("id"), "shard").agg(F.sum("w").alias("w"))
    own = label.select("id", F.col("shard").alias("here"))
    best = votes.join(own, "id").groupBy("id").agg(F.max_by("shard", F.struct("w", -F.col("shard"))).alias("to"), F.max("w").alias("top"), F.max(F.when(F.col("shard") == F.col("here"), F.col("w"))).alias("now"))
    moves = best.withColumn("gain", F.col("top") - F.coalesce("now", F.lit(0))).where(F.col("gain") > 0).where((F.col("id") + turn) % 2 == 0)
    if room is not None:
        moves = moves.join(size, "id").select("id", "to", (-F.col("gain")).alias("less"), cost.cast("long").alias("cost"))
        moves = exclusive_sum(moves, ["to", "less", "id"], "cost", "ahead")
        first = moves.groupBy("to").agg(F.min("ahead").alias("start"))
        moves = moves.join(F.broadcast(first), "to").join(F.broadcast(held), "to", "left")  # a row a label
        moves = moves.where(F.coalesce("held", F.lit(0)) + F.col("ahead") - F.col("start") + F.col("cost") <= room)
    return label.join(moves.select("id", "to"), "id", "left").select("id", F.coalesce("to", "shard").alias("shard"))


def offline_lp(p: Profile, k: int, iters: int = 10, slack: float = 0.1, balance: bool = True, hashed: bool = False, refine: int = 0) -> DataFrame:
    """(id, shard): label propagation with ceilings. Odd and even ids take turns; the first half of the passes holds vertex ceilings, the second half edge ceilings.

    ``hashed``: start from hashed instead of blocked labels. ``refine``: passes after that, which hold both ceilings (the tighter one counts).
    """
    t = Totals(p.n, p.m, k)
    near, size = durable(_neighbours(p), "neighbours"), p.vertices.select("id", "out_deg")
    start = (HashNodes() if hashed else BlockNodes()).expr(Vertex(F.col("id"), F.lit(None), F.lit(None)), t)
    label = durable(p.vertices.select("id", start.cast("int").alias("shard")), "labels")
    for i in range(iters + refine):
        by_edges = i >= iters // 2
        cost = F.col("out_deg") if by_edges else F.lit(1)
        room = math.ceil((1 + slack) * (p.m if by_edges else p.n) / k) if balance else None
        if i >= iters:  # both: a vertex costs its share of whichever ceiling it fills faster
            cost, room = F.greatest(F.ceil(F.col("out_deg") * p.n / max(1, p.m)), F.lit(1)), math.ceil((1 + slack) * 2 * p.n / k)
        held = label.join(size, "id").groupBy(F.col("shard").alias("to")).agg(F.sum(cost).alias("held")) if balance else None
        new = durable(_pass(near, label, size, i, room, cost, held), "labels")
        drop_durable(label)
        label = new
    drop_durable(near)
    return label


def multilevel(p: Profile, k: int, levels: int = 4, iters: int = 4) -> DataFrame:
    """(id, shard): the graph is coarsened by merging pairs of vertices that are each other's heaviest neighbour, the coarsest graph is cut by propagation, and the
    cut is projected back and refined level by level (B3)."""
    near = durable(_neighbours(p).where("a <> b"), "level")
    weight = durable(p.vertices.select("id", F.lit(1).cast("long").alias("out_deg")), "weights")
    maps: list[tuple[DataFrame, DataFrame, DataFrame]] = []
    for _ in range(levels):
        choice = near.groupBy("a").agg(F.max_by("b", F.struct("w", -F.col("b"))).alias("b"))
        pairs = choice.alias("x").join(choice.alias("y"), (F.col("x.b") == F.col("y.a")) & (F.col("y.b") == F.col("x.a"))).where("x.a < x.b").select(F.col("x.b").alias("id"), F.col("x.a").alias("into"))
        to = durable(weight.select("id").join(pairs, "id", "left").select("id", F.coalesce("into", "id").alias("into")), "merge")
        maps.append((near, weight, to))
        ends = near.join(to.select(F.col("id").alias("a"), F.col("into").alias("x")), "a").join(to.select(F.col("id").alias("b"), F.col("into").alias("y")), "b")
        near = durable(ends.where("x <> y").groupBy(F.col("x").alias("a"), F.col("y").alias("b")).agg(F.sum("w").alias("w")), "level")
        weight = durable(weight.join(to, "id").groupBy(F.col("into").alias("id")).agg(F.sum("out_deg").alias("out_deg")), "weights")
    room = math.ceil(1.1 * p.n / k)
    ranked = exclusive_sum(weight, ["id"], "out_deg", "ahead")
    label = durable(ranked.select("id", F.least(F.floor(F.col("ahead") * k / p.n), F.lit(k - 1)).cast("int").alias("shard")), "labels")
    for near, weight, to in [(near, weight, None), *reversed(maps)]:
        if to is not None:
            label = durable(to.join(label.select(F.col("id").alias("into"), "shard"), "into").select("id", "shard"), "labels")
        for i in range(iters):
            held = label.join(weight, "id").groupBy(F.col("shard").alias("to")).agg(F.sum("out_deg").alias("held"))
            label = durable(_pass(near, label, weight, i, room, F.col("out_deg"), held), "labels")
    return label
