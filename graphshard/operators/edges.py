"""Edge rules that see more than an edge's masters: degrees of both ends, cuts by row group, or the history of earlier edges.

Rules with history follow the rounds of ``operators.rounds``: edges are ordered by (src, dst), a reader's j-th of N edges belongs to round floor(j * R / N), and a
reader sees the state after the last round plus its own changes. All ties go to the lowest shard.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphshard.functions.rules import Edge, EdgeRule, Grid, Totals
from graphshard.plans.prefix import exclusive_sum
from graphshard.plans.storage import drop_durable, durable, shared_dir


class RandomEdge(EdgeRule):
    """An edge's ends, mixed, modulo k."""

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        return F.pmod(e.src * 1000003 + e.dst, F.lit(t.k))


class DegreeHash(EdgeRule):
    """The end of smaller degree (equal: the source), modulo k."""

    needs_totals = True

    def expr(self, e: Edge, t: Totals, threshold: int) -> Column:
        return F.pmod(F.when(F.col("total_dst") < F.col("total_src"), e.dst).otherwise(e.src), F.lit(t.k))


class Jagged(EdgeRule):
    """Blocked rows of shards; within a row group, destinations are cut into runs of near-equal edge counts."""

    def __init__(self, shape: tuple[int, int] | None = None):
        self.shape = shape

    def owners(self, edges: DataFrame, t: Totals, threshold: int, **options) -> DataFrame:
        g = Grid.of(self.shape, t.k)
        e = edges.withColumn("__row", F.floor(F.col("m_src") / g.cols).cast("int"))
        held = exclusive_sum(e.groupBy("__row", "dst").agg(F.count("*").alias("__c")), ["__row", "dst"], "__c", "__ahead")
        rows = held.groupBy("__row").agg(F.min("__ahead").alias("__start"), F.sum("__c").alias("__all"))
        cuts = held.join(F.broadcast(rows), "__row")  # at most k rows
        cuts = cuts.select("__row", "dst", F.floor((F.col("__ahead") - F.col("__start")) * g.cols / F.col("__all")).cast("int").alias("__col"))
        return e.join(cuts, ["__row", "dst"]).withColumn("owner", (F.col("__row") * g.cols + F.col("__col")).cast("int"))


def numbered(e: DataFrame, rounds: int) -> DataFrame:
    """Adds ``round`` and ``turn``, an edge's place among its reader's edges of the round."""
    e = exclusive_sum(e.withColumn("__one", F.lit(1).cast("long")), ["src", "dst"], "__one", "__at").drop("__one")
    held = e.groupBy("reader").agg(F.min("__at").alias("__start"), F.count("*").alias("__held"))
    e = e.join(F.broadcast(held), "reader")  # a row a reader
    j = F.col("__at") - F.col("__start")
    e = e.withColumn("round", F.floor(j * rounds / F.col("__held")).cast("int"))
    return e.withColumn("turn", j - F.ceil(F.col("round") * F.col("__held") / rounds)).drop("__at", "__start", "__held")


def _segments(loads: list[int]) -> list[tuple[int, list[int]]]:
    """From which turn on the least loaded shards take turns, and which they are, until the next load is reached."""
    order, out, at = sorted(range(len(loads)), key=lambda s: (loads[s], s)), [], 0
    for i, s in enumerate(order):
        if i + 1 == len(order) or loads[order[i + 1]] > loads[s]:
            out.append((at, sorted(order[: i + 1])))
            at += 0 if i + 1 == len(order) else (i + 1) * (loads[order[i + 1]] - loads[s])
    return out


def _filled(loads: list[int], edges: int) -> list[int]:
    """Edges that each shard gets when ``edges`` of them go to the least loaded one by one."""
    got, seg = [0] * len(loads), _segments(loads)
    for i, (start, shards) in enumerate(seg):
        end = min(edges, seg[i + 1][0]) if i + 1 < len(seg) else edges
        for rank, s in enumerate(shards):
            got[s] += max(0, (end - start - rank + len(shards) - 1) // len(shards))
    return got


def by_load(e: DataFrame, t: Totals, rounds: int = 10, **_) -> DataFrame:
    """The shard with the fewest edges. Only counts matter, so the driver works out all rounds from edges a reader and round, and edges are placed in one pass."""
    e = durable(numbered(e, rounds), "turns")
    counts = e.groupBy("reader", "round").agg(F.count("*").alias("c")).collect()  # at most k * rounds rows
    loads, table = [0] * t.k, []
    for r in range(rounds):
        table.append((r, _segments(loads)))
        gained = [_filled(loads, x["c"]) for x in counts if x["round"] == r]
        loads = [a + sum(g[s] for g in gained) for s, a in enumerate(loads)]
    seg = e.sparkSession.createDataFrame(table, "round int, __seg array<struct<start:bigint,shards:array<int>>>")
    e = e.join(F.broadcast(seg), "round")  # rounds rows of at most k segments
    now = F.element_at(F.filter("__seg", lambda s: s["start"] <= F.col("turn")), -1)
    return e.withColumn("__now", now).withColumn("owner", F.get("__now.shards", (F.col("turn") - F.col("__now.start")) % F.size("__now.shards")).cast("int"))


class FewestReplicas:
    """A shard that holds both ends, else one that holds either, else any; the least loaded of them."""

    def choose(self, u: int, v: int, du: int, dv: int, load: list[int]) -> int:
        among = (u & v) or (u | v)
        return min(shards_in(among) if among else range(len(load)), key=load.__getitem__)


class HighDegrees:
    """Replicates the end of higher partial degree first, with a balance term of weight ``balance``."""

    def __init__(self, balance: float = 1.0):
        self.balance = balance

    def gain(self, u: int, v: int, du: int, dv: int, k: int) -> np.ndarray:
        out, share = np.zeros(k), du / (du + dv)
        out[list(shards_in(u))] += 2 - share
        out[list(shards_in(v))] += 1 + share
        return out

    def room(self, load: list[int]) -> np.ndarray:
        top, low = max(load), min(load)
        return self.balance * (top - np.array(load, float)) / (1 + top - low)


#: bits -> the shards that they stand for, ascending; no more than MOST_MASKS are kept.
_SHARDS: dict[int, tuple[int, ...]] = {}
MOST_MASKS = 1 << 16


def shards_in(mask: int) -> tuple[int, ...]:
    got = _SHARDS.get(mask)
    if got is None:
        if len(_SHARDS) >= MOST_MASKS:
            _SHARDS.clear()
        got = _SHARDS[mask] = tuple(s for s in range(mask.bit_length()) if mask >> s & 1)
    return got


class Known:
    """What a reader knows during a round: shards' loads, and of the ends that it has met their shards, a bit each, and the edges seen there."""

    def __init__(self, loads: list[int]):
        self.load, self.at, self.seen = list(loads), {}, {}


#: Row number, both ends, and of either end the shards and edges seen when the round began.
Turn = tuple[int, int, int, int, int, int, int]


class InOrder:
    """Places each edge as it comes."""

    def __init__(self, rule):
        self.rule = rule

    def start(self, known: Known) -> None:
        self.known = known

    def take(self, turns: Iterable[Turn]) -> list[tuple[int, int]]:
        """(row number, shard) of each edge that is placed by now."""
        at, seen, load, out = self.known.at, self.known.seen, self.known.load, []
        for i, u, v, at_u, at_v, seen_u, seen_v in turns:
            for end, mask, before in ((u, at_u, seen_u), (v, at_v, seen_v)):
                if end not in at:
                    at[end], seen[end] = mask, before
                seen[end] += 1
            s = self.rule.choose(at[u], at[v], seen[u], seen[v], load)
            at[u] |= 1 << s
            at[v] |= 1 << s
            load[s] += 1
            out.append((i, s))
        return out

    def rest(self) -> list[tuple[int, int]]:
        return []


#: From loads so far apart on, one edge more may not show in a score.
FAR = 400_000_000


class BestOfWindow:
    """Holds ``size`` edges back and places the one whose best shard scores highest (ties: the one that came first, then the lowest shard). A round's end empties the window.

    Scores are compared at nine digits. With a balance of 1 few of them need to be worked out. An edge with a shard that holds both of its ends gains 3 there and at most
    2 elsewhere, and room is less than 1: if there are such edges, one of them is next. Of the shards that hold the same ends of an edge only the least loaded can be
    the best. Among edges with a shard for both ends the first one with the least loaded such shard is next, unless the score is so near the middle between two
    values of nine digits that the last bit of the gain decides.
    """

    def __init__(self, rule: HighDegrees, size: int):
        self.rule, self.size = rule, max(1, size)

    def start(self, known: Known) -> None:
        self.known, self.edges = known, []

    def plain(self, apart: int) -> bool:
        """Whether loads that differ also differ in score, so that a few scores do."""
        return self.rule.balance == 1 and apart < FAR

    def _scored(self) -> tuple[int, int]:
        """Place in the window and shard of the best edge, from all scores."""
        at, seen, k = self.known.at, self.known.seen, len(self.known.load)
        gains = [self.rule.gain(at[u], at[v], seen[u], seen[v], k) for _, u, v in self.edges]
        return divmod(int(np.round(np.vstack(gains) + self.rule.room(self.known.load), 9).argmax()), k)

    def _best(self) -> tuple[int, int]:
        edges, at, load = self.edges, self.known.at, self.known.load
        low, top = min(load), max(load)
        if not self.plain(top - low):
            return self._scored()
        apart, held, some = 1 + top - low, [], 0
        mask = self._level(low)
        clear = len(edges) == 1 or abs((3 + (top - low) / apart) * 1e9 % 1 - 0.5) > 1e-5
        for j, (_, u, v) in enumerate(edges):
            both = at[u] & at[v]
            if clear and (found := both & mask):
                return j, (found & -found).bit_length() - 1
            held.append(both)
            some |= both
        while clear and some:
            low = min(x for s, x in enumerate(load) if some >> s & 1)
            mask = self._level(low)
            if clear := len(edges) == 1 or abs((3 + (top - low) / apart) * 1e9 % 1 - 0.5) > 1e-5:
                j = next(j for j, both in enumerate(held) if both & mask)
                found = held[j] & mask
                return j, (found & -found).bit_length() - 1
        seen, best, most, shard, rooms = self.known.seen, -1, -1, 0, {}
        for j, (_, u, v) in enumerate(edges):
            if some and not held[j]:
                continue
            a, b = at[u], at[v]
            share = seen[u] / (seen[u] + seen[v])
            if some:
                parts = ((held[j], (2 - share) + (1 + share)),)
            else:
                parts = ((a, 2 - share), (b, 1 + share)) if a or b else (((1 << len(load)) - 1, 0.0),)
            for mask, gain in parts:
                if mask:
                    if (known := rooms.get(mask)) is None:
                        s = min(shards_in(mask), key=load.__getitem__)
                        known = rooms[mask] = (s, (top - load[s]) / apart)
                    s, room = known
                    score = round((gain + room) * 1e9)
                    if score > most or (score == most and j == best and s < shard):
                        best, most, shard = j, score, s
        return best, shard

    def _level(self, low: int) -> int:
        """The shards of that load."""
        mask, bit = 0, 1
        for x in self.known.load:
            if x == low:
                mask |= bit
            bit <<= 1
        return mask

    def _place(self) -> tuple[int, int]:
        at, load = self.known.at, self.known.load
        j, s = self._best()
        i, u, v = self.edges.pop(j)
        at[u] |= 1 << s
        at[v] |= 1 << s
        load[s] += 1
        return i, s

    def take(self, turns: Iterable[Turn]) -> list[tuple[int, int]]:
        """(row number, shard) of each edge that is placed by now."""
        at, seen, edges, size, out = self.known.at, self.known.seen, self.edges, self.size, []
        for i, u, v, at_u, at_v, seen_u, seen_v in turns:
            if u in at:
                seen[u] += 1
            else:
                at[u], seen[u] = at_u, seen_u + 1
            if v in at:
                seen[v] += 1
            else:
                at[v], seen[v] = at_v, seen_v + 1
            edges.append((i, u, v))
            if len(edges) >= size:
                out.append(self._place())
        return out

    def rest(self) -> list[tuple[int, int]]:
        return [self._place() for _ in range(len(self.edges))]


#: Shards a column of bits.
BITS = 62


def _bits(b: pa.RecordBatch, name: str) -> list[int]:
    """Each row's shards as one number, from as many columns as they take."""
    columns = [b.column(c).to_numpy().tolist() for c in b.schema.names if c.startswith(name)]
    return columns[0] if len(columns) == 1 else [sum(x << (BITS * i) for i, x in enumerate(row)) for row in zip(*columns, strict=True)]


def _reader_turns(worker: InOrder | BestOfWindow, loads: list[int], kept: list[str]):
    """Rows of readers' edges, sorted, with the state of either end, to the ``kept`` columns with owners. Rows stream through; what is held is a round's ends of one reader, and the batches of edges not yet placed."""

    def run(batches):
        last, at, waiting = None, 0, {}  # waiting: first row number -> the batch, and how many of its edges are not yet placed

        def owned(placed):
            if not placed:
                return
            i, s = (np.array(x) for x in zip(*placed, strict=True))
            starts = np.array(list(waiting))
            of = np.searchsorted(starts, i, "right") - 1
            for n in np.unique(of).tolist():
                mine, start = of == n, int(starts[n])
                b, left = waiting[start]
                if left == mine.sum():
                    del waiting[start]
                else:
                    waiting[start] = (b, left - int(mine.sum()))
                rows = b.take(pa.array(i[mine] - start))
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(s[mine], pa.int32())], names=[*kept, "owner"])

        for b in batches:
            if not b.num_rows:
                continue
            readers = b.column("reader").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(readers)) + 1).tolist(), b.num_rows]
            waiting[at] = (b.select(kept), b.num_rows)
            turns = list(zip(range(at, at + b.num_rows), *(b.column(c).to_numpy().tolist() for c in ("src", "dst")), _bits(b, "__at_src"), _bits(b, "__at_dst"), *(b.column(c).to_numpy().tolist() for c in ("__seen_src", "__seen_dst")), strict=True))
            at += b.num_rows
            out = []
            for a, z in zip(cuts, cuts[1:], strict=False):
                if readers[a] != last:
                    out += worker.rest() if last is not None else []
                    last = readers[a]
                    worker.start(Known(loads))
                out += worker.take(turns[a:z])
            yield from owned(out)
        if last is not None:
            yield from owned(worker.rest())

    return run


#: Vertices and columns of bits up to which the state is broadcast to the edges of a round; a larger one is joined by exchange.
BROADCAST = 1 << 21


def by_replicas(e: DataFrame, t: Totals, worker: InOrder | BestOfWindow, rounds: int = 10, most: int = 1 << 21, broadcast: int = BROADCAST) -> DataFrame:
    """Rules on replica sets. ``most``: edges that a reader takes in one round; rounds are added where readers hold more."""
    held = e.groupBy("reader").count().agg(F.max("count"), F.max("reader")).first()
    rounds, readers = max(rounds, math.ceil((held[0] or 0) / most)), 1 + (held[1] or 0)
    kept = e.columns
    e = durable(numbered(e, rounds), "turns")
    spark, loads = e.sparkSession, [0] * t.k
    bits = [f"at_{i}" for i in range(math.ceil(t.k / BITS))]
    new = [F.bit_or(F.expr(f"IF(owner DIV {BITS} = {i}, shiftleft(1L, owner % {BITS}), 0L)")).alias(c) for i, c in enumerate(bits)]
    root, state = f"{shared_dir(spark)}/placed-{uuid.uuid4().hex}", None
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in e.select(*kept).schema) + ", owner int"
    for r in range(rounds):
        now = e.where(F.col("round") == r).select(*kept)
        for end in ("src", "dst"):
            if state is None:
                now = now.select("*", *(F.lit(0).cast("long").alias(f"__{c.replace('_', f'_{end}_')}") for c in bits), F.lit(0).cast("long").alias(f"__seen_{end}"))
                continue
            known = state.select(F.col("id").alias(end), *(F.col(c).alias(f"__{c.replace('_', f'_{end}_')}") for c in bits), F.col("seen").alias(f"__seen_{end}"))
            now = now.join(F.broadcast(known) if t.n * len(bits) <= broadcast else known, end, "left")
        now = now.fillna(0, [c for c in now.columns if c not in kept])
        now = now.repartitionById(readers, F.col("reader").cast("int")).sortWithinPartitions("reader", "src", "dst")
        now.mapInArrow(_reader_turns(worker, loads, kept), schema).write.parquet(f"{root}/round-{r:06d}")
        got = spark.read.schema(schema).parquet(f"{root}/round-{r:06d}")
        for x in got.groupBy("owner").count().collect():  # at most k rows
            loads[x["owner"]] += x["count"]
        if r + 1 < rounds:
            ends = got.select(F.explode(F.array("src", "dst")).alias("id"), "owner").groupBy("id").agg(*new, F.count("*").alias("seen"))
            before = state
            if before is not None:
                ends = before.unionByName(ends).groupBy("id").agg(*(F.bit_or(c).alias(c) for c in bits), F.sum("seen").alias("seen"))
            state = durable(ends, "replicas")
            if before is not None:
                drop_durable(before)
    return spark.read.schema(schema).parquet(f"{root}/*")


class LeastLoaded(EdgeRule):
    """The shard with the fewest edges so far."""

    def owners(self, edges: DataFrame, t: Totals, threshold: int, rounds: int = 10, **options) -> DataFrame:
        return by_load(edges, t, rounds)


class Greedy(EdgeRule):
    """Least replicas first, by load."""

    def owners(self, edges: DataFrame, t: Totals, threshold: int, **options) -> DataFrame:
        return by_replicas(edges, t, InOrder(FewestReplicas()), **options)


class HighDegreeFirst(EdgeRule):
    """Replicates the end of higher partial degree first."""

    def __init__(self, balance: float = 1.0):
        self.balance = balance

    def owners(self, edges: DataFrame, t: Totals, threshold: int, **options) -> DataFrame:
        return by_replicas(edges, t, BestOfWindow(HighDegrees(self.balance), 1), **options)


class Windowed(EdgeRule):
    """A window over the stream of edges: the edge placed next is the one of the window that is cheapest to place, with the scores of high-degree-first (B6)."""

    def __init__(self, window: int = 16, balance: float = 1.0):
        self.window, self.balance = window, balance

    def owners(self, edges: DataFrame, t: Totals, threshold: int, **options) -> DataFrame:
        return by_replicas(edges, t, BestOfWindow(HighDegrees(self.balance), self.window), **options)
