"""Edge rules with tables or history against plain versions."""

import math

import numpy as np
import pytest

from graphshard.functions.catalog import MASTERS
from graphshard.functions.rules import Grid, Policy
from graphshard.operators import measures
from graphshard.operators.edges import BestOfWindow, HighDegrees, Known, Windowed, _filled, _segments, shards_in
from graphshard.operators.rounds import Capacity, assign
from graphshard.plans import partition as plan
from graphshard.sources.fixtures import kron


@pytest.fixture(scope="module")
def p(spark):
    return plan.profile(kron(spark, 6, 4))


def owners(x):
    return {(r["src"], r["dst"]): r["owner"] for r in x.edge_owner.collect()}


def rounds_of(p, k, rounds):
    """Edges of each reader, with their round, in order."""
    first = {r["id"]: r["first_edge"] for r in p.vertices.collect()}
    held = {}
    for r in sorted((r["src"], r["dst"]) for r in p.edges.collect()):
        held.setdefault(first[r[0]] // math.ceil((p.m + 1) / k), []).append(r)
    return [[(es[j], j * rounds // len(es)) for j in range(len(es))] for es in held.values()]


@pytest.mark.parametrize("loads", [[0, 0, 0], [5, 1, 3, 1], [2], [0, 7, 7, 0, 2]])
def test_filling_by_formula(loads):
    now, seq = list(loads), []
    for _ in range(40):
        s = now.index(min(now))
        now[s] += 1
        seq.append(s)
    for turns in range(41):
        assert _filled(loads, turns) == [seq[:turns].count(s) for s in range(len(loads))]
    for j, s in enumerate(seq):
        start, shards = [x for x in _segments(loads) if x[0] <= j][-1]
        assert shards[(j - start) % len(shards)] == s


def plain(p, k, rounds, choose):
    loads, at, deg, out = np.zeros(k), {}, {}, {}
    readers = rounds_of(p, k, rounds)
    for t in range(rounds):
        moves = []
        for es in readers:
            load, a, d = loads.copy(), {v: set(s) for v, s in at.items()}, dict(deg)
            for (u, v), r in es:
                if r != t:
                    continue
                d[u], d[v] = d.get(u, 0) + 1, d.get(v, 0) + 1
                s = choose(a.get(u, set()), a.get(v, set()), d[u], d[v], load)
                a.setdefault(u, set()).add(s)
                a.setdefault(v, set()).add(s)
                load[s] += 1
                moves.append((u, v, s))
        for u, v, s in moves:
            out[u, v] = s
            loads[s] += 1
            for x in (u, v):
                at.setdefault(x, set()).add(s)
                deg[x] = deg.get(x, 0) + 1
    return out


def least(u, v, du, dv, load):
    return int(load.argmin())


def near(u, v, du, dv, load):
    pool = (u & v) or (u | v) or set(range(len(load)))
    return min(pool, key=lambda s: (load[s], s))


def high(u, v, du, dv, load):
    scores = []
    for s in range(len(load)):
        gain = (2 - du / (du + dv)) * (s in u) + (2 - dv / (du + dv)) * (s in v)
        scores.append(round(gain + (load.max() - load[s]) / (1 + load.max() - load.min()), 9))
    return scores.index(max(scores))


@pytest.mark.parametrize("policy, choose", [("LLC", least), ("GRC", near), ("HDC", high)])
def test_history_follows_its_definition(p, policy, choose):
    assert owners(plan.place(p, policy, 4, rounds=3)) == plain(p, 4, 3, choose)


def plain_window(p, k, rounds, window):
    """The window's definition, every score worked out again for every edge that is placed."""
    loads, at, deg, out = np.zeros(k), {}, {}, {}
    readers = rounds_of(p, k, rounds)
    for t in range(rounds):
        moves = []
        for es in readers:
            load, a, d, held = loads.copy(), {v: set(s) for v, s in at.items()}, dict(deg), []
            todo = [e for e, r in es if r == t]
            while todo or held:
                while todo and len(held) < window:
                    u, v = todo.pop(0)
                    d[u] = d.get(u, 0) + 1
                    d[v] = d.get(v, 0) + 1
                    held.append((u, v))
                best = None
                for i, (u, v) in enumerate(held):
                    for s in range(k):
                        gain = (2 - d[u] / (d[u] + d[v])) * (s in a.get(u, ())) + (2 - d[v] / (d[u] + d[v])) * (s in a.get(v, ()))
                        score = round(gain + (load.max() - load[s]) / (1 + load.max() - load.min()), 9)
                        if best is None or score > best[0]:
                            best = (score, i, s)
                u, v = held.pop(best[1])
                a.setdefault(u, set()).add(best[2])
                a.setdefault(v, set()).add(best[2])
                load[best[2]] += 1
                moves.append((u, v, best[2]))
        for u, v, s in moves:
            out[u, v] = s
            loads[s] += 1
            for x in (u, v):
                at.setdefault(x, set()).add(s)
                deg[x] = deg.get(x, 0) + 1
    return out


@pytest.mark.parametrize("window", [1, 5])
def test_window_follows_its_definition(p, window):
    got = owners(plan.place(p, Policy(MASTERS["block_edges"], Windowed(window)), 4, rounds=3))
    assert got == plain_window(p, 4, 3, window)
    if window == 1:
        assert got == owners(plan.place(p, "HDC", 4, rounds=3))


class Counted(HighDegrees):
    asked = 0

    def gain(self, *about):
        self.asked += 1
        return super().gain(*about)


@pytest.mark.parametrize("window, k, apart", [(1, 4, 0), (16, 4, 0), (5, 9, 30), (16, 3, 1022), (7, 4, 200_000), (16, 4, 1_000_000), (16, 4, 10**9)])
def test_window_scores_only_what_may_win(window, k, apart):
    rng, placed, rules = np.random.default_rng(window), [], []
    ends = np.unique(rng.zipf(1.5, (3000, 2)) % 300, axis=0)
    ends = ends[ends[:, 0] != ends[:, 1]].tolist()
    before = [(int(rng.integers(0, 1 << k)), int(rng.integers(0, 9))) for _ in range(300)]
    for all_scores in (False, True):
        rule = Counted()
        worker = BestOfWindow(rule, window)
        if all_scores:
            worker.plain = lambda _: False
        worker.start(Known([apart] + [0] * (k - 1)))
        placed.append(worker.take((i, u, v, before[u][0], before[v][0], before[u][1], before[v][1]) for i, (u, v) in enumerate(ends)) + worker.rest())
        rules.append(rule.asked)
    assert placed[0] == placed[1] and sorted(i for i, _ in placed[0]) == list(range(len(ends)))
    assert rules[1] >= len(ends) and (rules[0] < rules[1] / 2 or apart >= 10**9)


def test_many_shards_and_a_state_too_large_to_broadcast(p):
    assert shards_in(1 << 69 | 5) == (0, 2, 69)
    for k, policy, choose in ((70, "HDC", high), (4, "GRC", near)):
        assert owners(plan.place(p, policy, k, rounds=2, broadcast=0)) == plain(p, k, 2, choose)


def test_more_rounds_where_a_reader_holds_much(p):
    biggest = max(len(es) for es in rounds_of(p, 4, 1))
    assert owners(plan.place(p, "GRC", 4, rounds=1, most=math.ceil(biggest / 2))) == plain(p, 4, 2, near)


def test_jagged_and_degree_hash(p):
    k, g = 4, Grid.auto(4)
    masters = {r["id"]: r["shard"] for r in plan.masters(p, MASTERS["block_edges"], k).collect()}
    edges = [(r["src"], r["dst"]) for r in p.edges.collect()]
    groups = {}
    for s, d in edges:
        groups.setdefault(masters[s] // g.cols, []).append(d)
    want = {(s, d): masters[s] // g.cols * g.cols + sum(x < d for x in groups[masters[s] // g.cols]) * g.cols // len(groups[masters[s] // g.cols]) for s, d in edges}
    assert owners(plan.place(p, "JVC", k)) == want
    total = {r["id"]: r["out_deg"] + r["in_deg"] for r in p.vertices.collect()}
    assert owners(plan.place(p, "DBH", k)) == {(s, d): (d if total[d] < total[s] else s) % k for s, d in edges}


def test_capacity_masters(p):
    got = {r["id"]: r["shard"] for r in assign(p, Capacity(), 4, readers=1, rounds=2).collect()}
    nbrs, own, nodes = {}, {}, [0] * 4
    for r in p.edges.collect():
        nbrs.setdefault(r["src"], []).append(r["dst"])
    for v in range(p.n):
        votes = [sum(own.get(d) == s for d in nbrs.get(v, [])) for s in range(4)]
        own[v] = min(range(4), key=lambda s: (-round(votes[s] * (1 - nodes[s] / math.ceil(p.n / 4)), 9), nodes[s], s))
        nodes[own[v]] += 1
    assert got == own


def test_replicas_pay(p):
    r = {name: measures.quality(plan.place(p, name, 4)).first()["replication"] for name in ("GRC", "HDC", "REC")}
    assert r["GRC"] <= r["REC"] and r["HDC"] <= r["REC"]
