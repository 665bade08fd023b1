"""The two rules of a policy: where a vertex's master lies, and which shard owns an edge.

A rule without history is a column expression; it stays inside generated code. Whether it needs a join depends on what it looks at:
an expression of the id is evaluated wherever an id is; a rule that is monotone in the id is turned into cut points, so that it too needs nothing but the
id; only a rule on other vertex columns is joined to the edges. A rule with history gives a kernel, which ``operators.rounds`` runs.

Users write their own rules as subclasses and combine any two in a ``Policy``. Survey items: C1-C5, C7, M1, M2, M7, E1-E3, E5.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Totals(NamedTuple):
    n: int
    m: int
    k: int


class Vertex(NamedTuple):
    """Columns that a pure master rule may use."""

    id: Column
    first_edge: Column
    out_deg: Column


class Edge(NamedTuple):
    """Columns that a pure edge rule may use."""

    src: Column
    dst: Column
    m_src: Column
    m_dst: Column
    out_deg: Column


@dataclass(frozen=True)
class StateSpec:
    """A rule's state: arrays of one number a shard, by name, and how readers' versions of each are merged after a round."""

    fields: dict[str, str] = field(default_factory=dict)

    def __post_init__(self):
        if bad := set(self.fields.values()) - {"sum", "max", "min"}:
            raise ValueError(f"state fields are merged by sum, max or min, not {sorted(bad)}")


class MasterRule:
    """Chooses the shard of a vertex's master.

    Pure rules define ``expr``; ``sees`` says what it looks at: "id", "blocks" (any vertex column, but shards ascend with ids) or "vertex".
    Rules with history declare ``state`` and define ``kernel``; ``sees_masters`` is False where they don't ask where neighbours' masters lie, which
    saves all exchange of masters until the end. The same arguments must always give the same answer.
    """

    state: StateSpec | None = None
    sees_masters = False
    sees = "vertex"

    def expr(self, v: Vertex, t: Totals) -> Column:
        raise NotImplementedError

    def kernel(self, t: Totals):
        """An object with ``choose(votes, state, degree, shard_hint) -> shard``, which changes ``state`` in place."""
        raise NotImplementedError

    def settled(self, v: Vertex, t: Totals) -> Column | None:
        """The shard of vertices that a rule with history places without it, null for others."""
        return None


class EdgeRule:
    """Chooses an edge's owner. Pure rules define ``expr``; others define ``owners``, which adds the column to a table of edges."""

    #: Whether ``owners`` needs the vertices' total degrees (columns total_src, total_dst).
    needs_totals = False

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        raise NotImplementedError

    def owners(self, edges: DataFrame, t: Totals, threshold: int, **options) -> DataFrame:
        c = Edge(*(F.col(x) for x in Edge._fields))
        return edges.withColumn("owner", self.expr(c, t, threshold).cast("int"))

    @property
    def pure(self) -> bool:
        return type(self).owners is EdgeRule.owners


class Policy(NamedTuple):
    """``orientation``: "out" reads edges by source, "in" by destination."""

    master: MasterRule
    edge: EdgeRule
    orientation: str = "out"


class Grid(NamedTuple):
    rows: int
    cols: int

    @classmethod
    def auto(cls, k: int) -> Grid:
        """As many columns as the largest divisor of k that is not above its root."""
        cols = max(d for d in range(1, math.isqrt(k) + 1) if k % d == 0)
        return cls(k // cols, cols)

    @classmethod
    def of(cls, shape: tuple[int, int] | None, k: int) -> Grid:
        g = cls.auto(k) if shape is None else cls(*shape)
        if g.rows * g.cols != k:
            raise ValueError(f"a {g.rows} by {g.cols} grid does not hold {k} shards")
        return g


def _int(c: Column) -> Column:
    return F.floor(c).cast("int")


def _longs(values: list[int]) -> Column:
    return F.expr(f"array({', '.join(f'{v}L' for v in values)})")  # folded to one constant


def case_of_cuts(x: Column, cuts: list[int]) -> Column:
    """How many of the ascending cuts are at or below x >= 0.

    A few cuts make a balanced tree of comparisons. More are looked up: ``x`` is dealt to equal buckets, whose first answer and whose few cuts stand in constant arrays, so
    the code stays short whatever the number of cuts. Where cuts crowd in a bucket (ids with enormous degrees in a row), a binary search does it.
    """
    if len(cuts) <= 16:

        def tree(lo: int, hi: int) -> Column:
            if lo == hi:
                return F.lit(lo)
            mid = (lo + hi) // 2
            return F.when(x < F.lit(cuts[mid]).cast("long"), tree(lo, mid)).otherwise(tree(mid + 1, hi))

        return tree(0, len(cuts))
    top, best = cuts[-1] + 1, None
    for bits in range(max(4, len(cuts).bit_length()), 15):
        size = -(-top // (1 << bits))
        held: list[list[int]] = [[] for _ in range(-(-top // size))]
        for c in cuts:
            held[c // size].append(c)
        most = max(map(len, held))
        if best is None or most < best[0]:
            best = (most, size, held)
        if most <= 2:
            break
    most, size, held = best
    if most > 16:
        steps = F.array(*(F.lit(2**i) for i in reversed(range(len(cuts).bit_length()))))
        return F.aggregate(steps, F.lit(0), lambda at, s: F.when((at + s <= len(cuts)) & (F.get(_longs(cuts), at + s - 1) <= x), at + s).otherwise(at))
    at = F.least(F.floor(x / size), F.lit(len(held) - 1)).cast("int")
    before = [0]
    for h in held:
        before.append(before[-1] + len(h))
    out = F.get(_longs(before[:-1]), at)
    for j in range(most):
        out = out + (x >= F.get(_longs([h[j] if j < len(h) else (1 << 63) - 1 for h in held]), at)).cast("int")
    return out.cast("int")


# ---- masters ---------------------------------------------------------------------------------------------------------


class BlockNodes(MasterRule):
    """Ids in k runs of equal length."""

    sees = "id"

    def expr(self, v: Vertex, t: Totals) -> Column:
        return _int(v.id / max(1, math.ceil(t.n / t.k)))


class BlockEdges(MasterRule):
    """Ids in k runs of near-equal numbers of out-edges."""

    sees = "blocks"

    def expr(self, v: Vertex, t: Totals) -> Column:
        return _int(v.first_edge / math.ceil((t.m + 1) / t.k))


class HashNodes(MasterRule):
    """The id modulo k; with a seed, a hash of both."""

    sees = "id"

    def __init__(self, seed: int | None = None):
        self.seed = seed

    def expr(self, v: Vertex, t: Totals) -> Column:
        return F.pmod(v.id if self.seed is None else F.xxhash64(v.id, F.lit(self.seed)), F.lit(t.k)).cast("int")


# ---- edges -----------------------------------------------------------------------------------------------------------


class BySource(EdgeRule):
    """With the source's master."""

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        return e.m_src


class ByDegree(EdgeRule):
    """Edges of hubs with the destination's master, others with the source's."""

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        return F.when(e.out_deg > threshold, e.m_dst).otherwise(e.m_src)


class ByGrid(EdgeRule):
    """Shards on a grid: the source's master chooses the row (blocked), the destination's the column (cyclic)."""

    def __init__(self, shape: tuple[int, int] | None = None):
        self.shape = shape

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        g = Grid.of(self.shape, t.k)
        return _int(e.m_src / g.cols) * g.cols + e.m_dst % g.cols


class Checkerboard(ByGrid):
    """As the grid, with blocked columns too."""

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        g = Grid.of(self.shape, t.k)
        return _int(e.m_src / g.cols) * g.cols + _int(e.m_dst / g.rows)
