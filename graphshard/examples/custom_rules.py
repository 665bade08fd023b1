"""Rules as a user writes them: a pure pair, and a master rule with history that does not ask where neighbours are."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from graphshard.functions.rules import Edge, EdgeRule, MasterRule, StateSpec, Totals, Vertex


class Stripes(MasterRule):
    """Runs of ``width`` ids dealt to the shards in turn."""

    sees = "id"

    def __init__(self, width: int = 16):
        self.width = width

    def expr(self, v: Vertex, t: Totals) -> Column:
        return (F.floor(v.id / self.width) % t.k).cast("int")


class WithLowerEnd(EdgeRule):
    """With the master of the end that has the lower id."""

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        return F.when(e.src < e.dst, e.m_src).otherwise(e.m_dst)


class ByOutDegree(MasterRule):
    """Looks at a vertex column that no cut points can stand for, so its masters are joined."""

    sees = "vertex"

    def expr(self, v: Vertex, t: Totals) -> Column:
        return (v.out_deg % t.k).cast("int")


class _Fewest:
    def choose(self, votes: np.ndarray, state: dict[str, np.ndarray], degree: int) -> int:
        best = int(state["edges"].argmin())
        state["edges"][best] += degree
        state["largest"][best] = max(state["largest"][best], degree)
        return best


class FewestEdges(MasterRule):
    """The shard whose vertices have the fewest out-edges so far; also remembers each shard's greatest degree."""

    state = StateSpec({"edges": "sum", "largest": "max"})

    def kernel(self, t: Totals) -> _Fewest:
        return _Fewest()
