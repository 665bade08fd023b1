"""Master rules with history, in bulk-synchronous rounds (survey items M3-M6, M8, S2-S5).

The schedule is fixed before anything runs: vertices are dealt to readers by edge blocks and processed by id; a reader's j-th of N vertices belongs to round
floor(j * R / N), or to one of rounds that double in size. Ids are dense, so reader, place and round of a vertex are expressions of its id. In a round a reader sees the masters of all earlier rounds
and its own of this one, and the state as it was after the last round (or ``staleness`` rounds before that) plus its own changes.

Votes of earlier rounds are counted by a join. A reader's rows of a round - vote counts, neighbours of the same round, then the vertex - stream in order through its
kernel, which holds the masters of that round only; rounds are added until none has more than ``most`` vertices of a reader. Readers give back their state with
their masters; states are merged as the rule declares, and are all that passes through the driver.
"""

from __future__ import annotations

import math
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphshard.functions.rules import BlockEdges, MasterRule, StateSpec, Totals, Vertex, case_of_cuts
from graphshard.plans.partition import Profile, reader_cuts
from graphshard.plans.storage import drop_durable, durable, shared_dir

State = dict[str, np.ndarray]


def default_alpha(n: int, m: int, k: int, gamma: float) -> float:
    return m * k ** (gamma - 1) / n**gamma


class Scores:
    """Neighbour votes less a penalty on a shard's load; ties go to the lowest shard."""

    def __init__(self, t: Totals, rule: Affinity):
        self.gamma = rule.gamma
        self.alpha = default_alpha(t.n, t.m, t.k, rule.gamma) if rule.alpha is None else rule.alpha
        self.mu, self.load, self.increment = t.n / max(1, t.m), rule.load, rule.increment

    def charge(self, best: int, state: State, degree: int) -> None:
        state["nodes"][best] += 1
        state["edges"][best] += degree if self.increment == "degree" else 1

    def choose(self, votes: np.ndarray, state: State, degree: int) -> int:
        weight = (state["nodes"] + self.mu * state["edges"]) / 2 if self.load else state["nodes"]
        score = votes - self.alpha * self.gamma * np.power(weight, self.gamma - 1)
        best = int(np.round(score, 9).argmax())
        self.charge(best, state, degree)
        return best


class Affinity(MasterRule):
    """Where most neighbours already are, less a growing penalty on the vertices there (M3)."""

    state = StateSpec({"nodes": "sum", "edges": "sum"})
    sees_masters = True
    load = False

    def __init__(self, gamma: float = 1.5, alpha: float | None = None, increment: str = "degree"):
        self.gamma, self.alpha, self.increment = gamma, alpha, increment

    def kernel(self, t: Totals) -> Scores:
        return Scores(t, self)


class AffinityLoad(Affinity):
    """The same against the mean of vertices and scaled edges; hubs go to their edge block unasked (M4)."""

    load = True

    def __init__(self, threshold: int = 1000, hub_updates_state: bool = False, **options):
        super().__init__(**options)
        self.threshold, self.hub_updates_state = threshold, hub_updates_state

    def settled(self, v: Vertex, t: Totals) -> Column:
        return F.when(v.out_deg > self.threshold, BlockEdges().expr(v, t))


class Room:
    """Votes times the share of a shard's capacity that is left; ties go to the smaller shard, then to the lower one."""

    def __init__(self, t: Totals):
        self.k, self.most = t.k, max(1, -(-t.n // t.k))

    def choose(self, votes: np.ndarray, state: State, degree: int) -> int:
        score = np.round(votes * (1 - state["nodes"] / self.most), 9)
        best = int(np.lexsort((np.arange(self.k), state["nodes"], -score))[0])
        state["nodes"][best] += 1
        return best


class Capacity(MasterRule):
    """Linear deterministic greedy placement (M8)."""

    state = StateSpec({"nodes": "sum"})
    sees_masters = True

    def kernel(self, t: Totals) -> Room:
        return Room(t)


def with_options(rule: MasterRule, **options) -> MasterRule:
    """The rule with other parameters, where it has them."""
    own = {x: v for x, v in options.items() if v is not None and hasattr(rule, x)}
    return type(rule)(**(vars(rule) | own)) if own else rule


#: Doubling rounds at most: 2 ** 20 times a reader's vertices stay far below a long's limit.
MAX_DOUBLINGS = 20


class Schedule:
    """Reader and round of a vertex, as expressions of its id.

    ``doubling``: each round is twice the one before, so that few rounds settle much while early ones, in which little is known, stay small. What a reader holds
    beyond ``most`` vertices follows in rounds of ``most``.
    """

    def __init__(self, p: Profile, readers: int, rounds: int, most: int, doubling: bool = False):
        self.cuts = reader_cuts(p, readers)
        self.starts = [0, *self.cuts]
        self.held = [b - a for a, b in zip(self.starts, [*self.cuts, p.n], strict=True)]
        self.most, self.growing = most, min(rounds, MAX_DOUBLINGS) if doubling else 0
        biggest = max(self.held)
        self.rounds = self.growing + math.ceil(max(0, biggest - most) / most) if doubling else max(rounds, math.ceil(biggest / most))

    def _at(self, values: list[int], reader: Column) -> Column:
        return F.get(F.array(*(F.lit(v).cast("long") for v in values)), reader)

    def reader(self, id_: Column) -> Column:
        return case_of_cuts(id_, self.cuts)

    def round(self, id_: Column) -> Column:
        r = self.reader(id_)
        j, held = id_ - self._at(self.starts, r), self._at(self.held, r)
        if not self.growing:
            return F.floor(j * self.rounds / held).cast("int")
        # Round i of a reader's first ``most`` vertices is twice round i - 1, in whole numbers: the binary digits of a vertex's part of 2 ** growing - 1, plus 1.
        head = F.least(held, F.lit(self.most).cast("long"))
        part = F.call_function("div", j * (2**self.growing - 1), head)
        return F.when(j < head, F.length(F.bin(part + 1)) - 1).otherwise(self.growing + F.call_function("div", j - head, F.lit(self.most).cast("long"))).cast("int")


#: Rows of a reader's round, in the order in which its kernel reads them: what is known about a vertex comes before the vertex.
_VOTE, _NEAR, _VERTEX = 0, 1, 2
_ROWS = "id long, shard int, reader int, state array<double>"


def _kernel_pass(kernel, held, k: int, fields: list[str], hub_updates: bool):
    """(reader, id, kind, a, b) rows, sorted, to masters and to each reader's state at the end of the round."""

    def run(batches):
        own: dict[int, int] = {}
        state: State = {}
        votes = np.zeros(k)
        last = None

        def end():
            flat = np.concatenate([state[f] for f in fields]) if fields else np.zeros(0)
            return None, None, last, flat.tolist()

        for b in batches:
            out = []
            for reader, id_, kind, x, y in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if reader != last:
                    if last is not None:
                        out.append(end())
                    own, last = {}, reader
                    state = {f: v.copy() for f, v in held.value.items()}
                if kind == _VOTE:
                    votes[x] += y
                elif kind == _NEAR:
                    votes[own[x]] += 1
                else:
                    if y is None:
                        own[id_] = kernel.choose(votes, state, x)
                    else:
                        own[id_] = y
                        if hub_updates:
                            kernel.charge(y, state, x)
                    out.append((id_, own[id_], reader, None))
                    votes[:] = 0
            yield _placed(out)
        if last is not None:
            yield _placed([end()])

    def _placed(out: list[tuple]) -> pa.RecordBatch:
        cols = list(zip(*out, strict=True)) if out else [[]] * 4
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.float64())), strict=True)], names=["id", "shard", "reader", "state"])

    return run


def merged(spec: StateSpec, start: State, ends: list[State]) -> State:
    """Readers' states as one: changes add up, or the greatest or least value counts."""
    out = {}
    for f, how in spec.fields.items():
        found = np.array([e[f] for e in ends]) if ends else np.zeros((0, len(start[f])))
        out[f] = start[f] + (found - start[f]).sum(0) if how == "sum" else getattr(np, how)(np.vstack([found, start[f]]), axis=0)
    return out


def assign(p: Profile, rule: MasterRule, k: int, readers: int | None = None, rounds: int = 10, staleness: int = 0, most: int = 1 << 20, doubling: bool = False, **options) -> DataFrame:
    """(id, shard) by a rule with history; ``options`` override the rule's own parameters. Rules that don't see masters skip all look-ups (S2)."""
    spark, t = p.vertices.sparkSession, Totals(p.n, p.m, k)
    rule = with_options(rule, **options)
    spec, fields, kernel = rule.state, list(rule.state.fields), rule.kernel(t)
    plan = Schedule(p, readers or k, rounds, most, doubling)
    v = Vertex(*(F.col(x) for x in Vertex._fields))
    hub = rule.settled(v, t)
    timed = p.vertices.select("id", "out_deg", plan.reader(v.id).alias("reader"), plan.round(v.id).alias("round"), (F.lit(None) if hub is None else hub).cast("int").alias("hub"))
    timed = durable(timed.repartitionByRange("round", "id").sortWithinPartitions("round", "id"), "schedule")
    looks = None
    if rule.sees_masters:
        src, dst = F.col("src"), F.col("dst")
        e = p.edges if hub is None else p.edges.where(F.col("out_deg") <= rule.threshold)
        e = e.select("src", "dst", plan.reader(src).alias("reader"), plan.round(src).alias("round"), plan.reader(dst).alias("r2"), plan.round(dst).alias("t2"))
        e = e.where("t2 < round or (t2 = round and r2 = reader and dst < src)").select("src", "dst", "reader", "round", "t2")
        looks = durable(e.repartitionByRange("round", "src").sortWithinPartitions("round", "src"), "looks")
    root = f"{shared_dir(spark)}/masters-{uuid.uuid4().hex}"
    states: list[State] = [{f: np.zeros(k) for f in fields}]
    columns = ("reader", "id", "kind", "x", "y")
    for r in range(plan.rounds):
        now = timed.where(F.col("round") == r)
        rows = now.select("reader", "id", F.lit(_VERTEX).alias("kind"), F.col("out_deg").alias("x"), F.col("hub").cast("long").alias("y"))
        if looks is not None:
            mine = looks.where(F.col("round") == r)
            rows = rows.unionByName(mine.where("t2 = round").select("reader", F.col("src").alias("id"), F.lit(_NEAR).alias("kind"), F.col("dst").alias("x"), F.lit(None).cast("long").alias("y")))
            if r:
                done = spark.read.schema(_ROWS).parquet(f"{root}/*").where("id is not null").select(F.col("id").alias("dst"), "shard")
                old = mine.where("t2 < round").join(done, "dst").groupBy("reader", F.col("src").alias("id"), "shard").agg(F.count("*").alias("y"))
                rows = rows.unionByName(old.select("reader", "id", F.lit(_VOTE).alias("kind"), F.col("shard").cast("long").alias("x"), "y"))
        seen = states[max(0, len(states) - 1 - staleness)]
        held = spark.sparkContext.broadcast(seen)  # a few numbers a shard
        order = rows.select(*columns).repartition(min(readers or k, max(8, spark.sparkContext.defaultParallelism)), "reader").sortWithinPartitions("reader", "id", "kind", "x")
        part = f"{root}/round-{r:06d}"
        order.mapInArrow(_kernel_pass(kernel, held, k, fields, getattr(rule, "hub_updates_state", False)), _ROWS).write.parquet(part)
        held.unpersist()
        found = spark.read.schema(_ROWS).parquet(part).where("id is null").collect()  # a row a reader
        ends = [np.array(x["state"]) for x in sorted(found, key=lambda x: x["reader"])]
        split = [dict(zip(fields, np.split(e, len(fields)), strict=True)) if fields else {} for e in ends]
        # Readers changed the state that they saw; what they changed is merged into the newest one.
        newest = states[-1]
        moved = [{f: newest[f] + (s[f] - seen[f]) if spec.fields[f] == "sum" else s[f] for f in fields} for s in split]
        states.append(merged(spec, newest, moved))
    drop_durable(*(x for x in (timed, looks) if x is not None))
    return spark.read.schema(_ROWS).parquet(f"{root}/*").where("id is not null").select("id", "shard")
