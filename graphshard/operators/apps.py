"""Graph applications as supersteps on a placement (survey items A1-A5, Q16-Q19, Q21).

Edges lie by (owner, source) for the whole run and are never exchanged again. A superstep refreshes the copies that have outgoing edges on some shard - values of changed
vertices only -, works inside shards, and reduces one partial value a (shard, vertex) at the vertex's master. State is cut to storage every superstep.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphshard.plans.partition import Placed, Profile
from graphshard.plans.storage import drop_durable, durable


class Run(NamedTuple):
    """Values, and (superstep, changed, refreshed, active edges and their balance over shards) of every superstep."""

    values: DataFrame
    steps: list[tuple]


def top_source(p: Profile) -> int:
    return p.vertices.orderBy(F.desc("out_deg"), "id").limit(1).first()["id"]


class Shards:
    """A placement laid out for supersteps."""

    def __init__(self, x: Placed, step: Column | None = None):
        columns = ["owner", "src", "dst", (F.lit(0.0) if step is None else step).alias("step")]
        self.k = x.totals.k
        self.files = durable(x.edge_owner.select(*columns), "app-edges")
        # Cached partitions keep their place and come back from the files if an executor is lost.
        self.edges = self.files.repartition("owner", "src").persist(StorageLevel.DISK_ONLY)
        self.copies = self.files.groupBy(F.col("src").alias("id"), "owner").agg(F.count("*").alias("out")).repartition("id").persist(StorageLevel.DISK_ONLY)

    def refresh(self, front: DataFrame) -> DataFrame:
        """(owner, src, value): changed values at every copy that has outgoing edges."""
        return front.join(self.copies, "id").select("owner", F.col("id").alias("src"), "value", "out")

    def close(self) -> None:
        self.edges.unpersist()
        self.copies.unpersist()
        drop_durable(self.files)


def work(sent: DataFrame, k: int) -> tuple:
    """Copies refreshed, edges active, and the most edges of a shard over their mean."""
    by = sent.groupBy("owner").agg(F.count("*").alias("c"), F.sum("out").alias("e"))
    r = by.agg(F.sum("c").alias("c"), F.sum("e").alias("e"), F.max("e").alias("most")).first()
    return (r["c"] or 0, r["e"] or 0, round((r["most"] or 0) * k / r["e"], 6) if r["e"] else 0.0)


def _relax(x: Placed, p: Profile, start: DataFrame, step: Column, limit: int, measured: bool = False) -> Run:
    """Least-value propagation from changed vertices only: ``step`` is what an edge adds."""
    shards, steps = Shards(x, step), []
    held = durable(p.vertices.select("id").join(start, "id", "left").select("id", "value", F.col("value").isNotNull().alias("changed")), "app-state")
    for i in range(limit):
        front = held.where("changed").select("id", "value")
        sent = shards.refresh(front)
        if measured:
            steps.append((i, front.count(), *work(sent, shards.k)))
        local = shards.edges.join(sent.select("owner", "src", "value"), ["owner", "src"]).select("dst", (F.col("value") + F.col("step")).alias("value"))
        news = local.groupBy(F.col("dst").alias("id")).agg(F.min("value").alias("new"))
        better = F.coalesce(F.col("new") < F.col("value"), F.col("new").isNotNull() & F.col("value").isNull())
        new = durable(held.select("id", "value").join(news, "id", "left").select("id", F.least("value", "new").alias("value"), better.alias("changed")), "app-state")
        drop_durable(held)
        held = new
        if not held.where("changed").limit(1).count():
            break
    shards.close()
    return Run(held.select("id", "value"), steps)


def _from_source(p: Profile, source: int | None) -> DataFrame:
    s = top_source(p) if source is None else source
    return p.vertices.where(F.col("id") == s).select("id", F.lit(0).cast("double").alias("value"))


def bfs_run(x: Placed, p: Profile, source: int | None = None, measured: bool = False) -> Run:
    return _relax(x, p, _from_source(p, source), F.lit(1.0), p.n, measured)


def edge_weight() -> Column:
    """The edge's own weight, else one made of its ends."""
    return F.coalesce("weight", (1 + (F.col("src") * 7 + F.col("dst") * 13) % 10).cast("double"))


def sssp_run(x: Placed, p: Profile, source: int | None = None, measured: bool = False) -> Run:
    return _relax(x, p, _from_source(p, source), edge_weight(), p.n, measured)


def cc_run(x: Placed, p: Profile, measured: bool = False) -> Run:
    """Least id of the component; the placement must be of a symmetric graph."""
    run = _relax(x, p, p.vertices.select("id", F.col("id").cast("double").alias("value")), F.lit(0.0), p.n, measured)
    return Run(run.values.select("id", F.col("value").cast("long").alias("value")), run.steps)


def pagerank_run(x: Placed, p: Profile, max_iter: int = 100, tol: float = 1e-6, damping: float = 0.85, measured: bool = False) -> Run:
    """Rank by supersteps until no vertex moves by ``tol``; a step's residual is the greatest move."""
    shards, steps = Shards(x), []
    held = durable(p.vertices.select("id", "out_deg", F.lit(1.0 / max(1, p.n)).alias("value")), "app-rank")
    for i in range(max_iter):
        share = held.where("out_deg > 0").select("id", (F.col("value") / F.col("out_deg")).alias("value"))
        sent = shards.refresh(share)
        local = shards.edges.join(sent.select("owner", "src", "value"), ["owner", "src"])
        got = local.groupBy(F.col("dst").alias("id")).agg(F.sum("value").alias("s"))
        new = durable(held.join(got, "id", "left").select("id", "out_deg", F.col("value").alias("old"), ((1 - damping) / p.n + damping * F.coalesce("s", F.lit(0.0))).alias("value")), "app-rank")
        moved = new.agg(F.max(F.abs(F.col("value") - F.col("old")))).first()[0] or 0.0
        if measured:
            steps.append((i, p.n, *work(sent, shards.k), moved))
        drop_durable(held)
        held = new
        if moved < tol:
            break
    shards.close()
    return Run(held.select("id", "value"), steps)


def bfs(x: Placed, p: Profile, source: int | None = None) -> DataFrame:
    return bfs_run(x, p, source).values


def sssp(x: Placed, p: Profile, source: int | None = None) -> DataFrame:
    return sssp_run(x, p, source).values


def cc(x: Placed, p: Profile) -> DataFrame:
    return cc_run(x, p).values


def pagerank(x: Placed, p: Profile, max_iter: int = 100, tol: float = 1e-6, damping: float = 0.85) -> DataFrame:
    return pagerank_run(x, p, max_iter, tol, damping).values


def supersteps(run: Run, spark) -> DataFrame:
    """(superstep, changed, refreshed, active_edges, work_balance) as a table (Q18, Q19)."""
    return spark.createDataFrame([s[:5] for s in run.steps], "superstep int, changed long, refreshed long, active_edges long, work_balance double")


def plain_pagerank(p: Profile, iters: int, damping: float = 0.85) -> DataFrame:
    """The same without any partition (B8)."""
    rank = p.vertices.select("id", "out_deg", F.lit(1.0 / p.n).alias("value"))
    for _ in range(iters):
        got = p.edges.select("src", "dst").join(rank.where("out_deg > 0").select(F.col("id").alias("src"), (F.col("value") / F.col("out_deg")).alias("s")), "src").groupBy(F.col("dst").alias("id")).agg(F.sum("s").alias("s"))
        rank = durable(rank.join(got, "id", "left").select("id", "out_deg", ((1 - damping) / p.n + damping * F.coalesce("s", F.lit(0.0))).alias("value")), "plain-rank")
    return rank.select("id", "value")


def plain_least(p: Profile, start: DataFrame, step: Column) -> DataFrame:
    """Least-value propagation without any partition (B8)."""
    state = durable(p.vertices.select("id").join(start, "id", "left"), "plain-state")
    while True:
        news = p.edges.join(state.where("value is not null").select(F.col("id").alias("src"), "value"), "src").groupBy(F.col("dst").alias("id")).agg(F.min(F.col("value") + step).alias("new"))
        new = durable(state.join(news, "id", "left").select("id", F.least("value", "new").alias("value"), F.col("value").alias("old")), "plain-state")
        drop_durable(state)
        if not new.where("not (value <=> old)").limit(1).count():
            return new.select("id", "value")
        state = new.select("id", "value")


def verify(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: vertices whose values differ, and the greatest difference (Q21)."""
    both = a.join(b.select("id", F.col("value").alias("other")), "id", "full")
    return both.agg(F.count_if(~F.col("value").eqNullSafe(F.col("other")) & (F.coalesce(F.abs(F.col("value") - F.col("other")), F.lit(1.0)) > 1e-9)).alias("differing"), F.coalesce(F.round(F.max(F.abs(F.col("value") - F.col("other"))), 6), F.lit(0.0)).alias("most"))
