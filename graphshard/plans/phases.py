"""Experiments: the clock of a partitioning's phases, its repetitions and ratios (survey items Q13-Q16, Q22, W1-W9)."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame

from graphshard.operators import apps, baseline, measures
from graphshard.plans import partition as plan
from graphshard.plans.storage import drop_durable, durable
from graphshard.sources.fixtures import Graph

APPS = {"bfs": apps.bfs_run, "cc": apps.cc_run, "pagerank": apps.pagerank_run, "sssp": apps.sssp_run}


def _write(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


class Clock:
    """Seconds by phase."""

    def __init__(self):
        self.took: dict[str, float] = {}

    def __call__(self, phase: str, work: Callable):
        began = time.perf_counter()
        out = work()
        self.took[phase] = self.took.get(phase, 0.0) + time.perf_counter() - began
        return out


def time_policy(p: plan.Profile, policy: str, k: int, **options) -> dict[str, float]:
    """Seconds of masters, edge assignment and construction of a policy on a graph that has been read."""
    clock = Clock()
    x = clock("masters", lambda: plan.place(p, policy, k, **options))
    if x.lists is not None:  # what a reader read is its shard: no edge is looked at by itself
        clock("assignment", lambda: None)
        clock("construction", lambda: _write(plan.adjacency(x)))
        return clock.took
    owned = clock("assignment", lambda: durable(x.edge_owner, "owners"))
    clock("construction", lambda: _write(plan.adjacency(plan.Placed(x.masters, owned, x.totals))))
    drop_durable(owned)
    return clock.took


def time_read(make: Callable[[], Graph]) -> tuple[plan.Profile, float]:
    """A graph read, profiled and kept as neighbour lists, and the seconds that took."""
    began = time.perf_counter()
    p = plan.profile(make())
    plan.neighbour_lists(p)
    return p, time.perf_counter() - began


def repeated(work: Callable[[], dict[str, float]], times: int = 3) -> dict[str, float]:
    """The mean of some runs, phase by phase, and their total."""
    runs = [work() for _ in range(times)]
    mean = {phase: sum(r[phase] for r in runs) / times for phase in runs[0]}
    return mean | {"total": sum(mean.values())}


def time_baseline(p: plan.Profile, k: int, iters: int = 10) -> dict[str, float]:
    """Seconds of the offline baseline's masters; it builds no partitions."""
    clock = Clock()
    clock("masters", lambda: _write(baseline.offline_lp(p, k, iters)))
    return clock.took


def speedups(policies: dict[str, list[float]], base: list[float]) -> dict[str, float]:
    """Geometric mean over runs of the baseline's seconds over each policy's."""
    return {name: math.exp(sum(math.log(b / s) for s, b in zip(seconds, base, strict=True)) / len(base)) for name, seconds in policies.items()}


def time_app(x: plan.Placed, p: plan.Profile, app: str) -> tuple[float, list[tuple]]:
    """Seconds of an application on a placement, and its supersteps."""
    began = time.perf_counter()
    run = APPS[app](x, p, measured=True)
    _write(run.values)
    return time.perf_counter() - began, run.steps


def rounds_sweep(p: plan.Profile, policy: str, k: int, rounds: tuple[int, ...] = (1, 10, 100, 1000), run: tuple[str, ...] = (), **options) -> list[dict]:
    """Time and quality of a policy by number of rounds, and of applications on what it gives (W8, W9)."""
    out = []
    for r in rounds:
        seconds = sum(time_policy(p, policy, k, rounds=r, **options).values())
        x = plan.place(p, policy, k, rounds=r, **options)
        out.append({"rounds": r, "seconds": seconds} | measures.quality(x).first().asDict() | {a: time_app(x, p, a)[0] for a in run})
    return out


def buffer_sweep(x: plan.Placed, sizes: tuple[int, ...] = (0, 4 << 20, 8 << 20, 16 << 20, 32 << 20)) -> DataFrame:
    """Bytes and modelled messages by buffer size (W7)."""
    return measures.traffic_totals(x, sizes)
