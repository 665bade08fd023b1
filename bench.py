"""Runs headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Graphs are made of the tables and written first (``make_*``); reading them back and profiling them is the reading phase. A policy's seconds are those of masters,
edge assignment and construction, the mean of $BENCH_REPEATS runs for policies without history; the offline baseline's are of its masters only. ``speedup`` is the baseline's seconds
over a policy's, reading included in both, at the same number of shards; ``partition_only`` the same without reading.
"""

import json
import os
import shutil
import sys
import tempfile

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([os.path.dirname(os.path.abspath(__file__)), os.environ.get("PYTHONPATH", "")])


def main() -> None:
    from pyspark.sql import SparkSession

    from graphshard.operators import measures
    from graphshard.plans import partition as plan
    from graphshard.plans import phases
    from graphshard.plans.storage import durable
    from graphshard.queries import HUB
    from graphshard.sources.fixtures import FIXTURES, Graph

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus, repeats = os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_REPEATS", "3"))
    shared = tempfile.mkdtemp()
    conf = {"spark.sql.shuffle.partitions": "16", "spark.driver.memory": "8g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.checkpoint.dir": f"file://{shared}"}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    took: dict[str, float] = {}
    split: dict[str, dict[str, float]] = {}
    facts: dict[str, dict] = {"edges": {}, "speedup": {}, "partition_only": {}, "quality": {}}

    def keep(name: str, seconds: float, parts: dict[str, float] | None = None) -> float:
        took[name] = round(seconds, 3)
        if parts:
            split[name] = {x: round(v, 3) for x, v in parts.items() if x != "total"}
        return seconds

    def policy(p, f: str, name: str, k: int, times: int = 1, **options) -> float:
        run = phases.repeated(lambda: phases.time_policy(p, name, k, threshold=HUB[f], **options), times)
        return keep(f"partition_{name}_{f}_k{k}" + (f"_r{options['rounds']}" if "rounds" in options else ""), run["total"], run)

    small, _ = phases.time_read(lambda: FIXTURES["trade"](spark, sf))  # code is loaded and compiled before the clock runs
    for name in ("CVC", "SVC"):
        phases.time_policy(small, name, 4)
    base: dict[str, float] = {}
    read: dict[str, float] = {}
    ours: dict[str, dict[str, float]] = {}
    for f in ("copart", "lexgraph"):
        clock = phases.Clock()

        def make(f=f) -> Graph:
            g = FIXTURES[f](spark, sf)
            return Graph(durable(g.edges, "bench"), g.n)

        g = clock("make", make)
        keep(f"make_{f}", clock.took["make"])
        p, seconds = phases.time_read(lambda g=g: g)
        read[f] = keep(f"read_profile_{f}", seconds)
        facts["edges"][f] = p.m
        for name in ("EEC", "HVC", "CVC"):
            policy(p, f, name, 128, repeats)
        keep(f"traffic_CVC_{f}_k128", clock("traffic", lambda p=p: phases.buffer_sweep(plan.place(p, "CVC", 128)).collect()) and clock.took["traffic"])
        ours[f] = {name: policy(p, f, name, 16, repeats) for name in ("EEC", "HVC", "CVC")}
        if f == "copart":
            ours[f] |= {name: policy(p, f, name, 16, rounds=10) for name in ("FEC", "GVC", "SVC")}
        base[f] = keep(f"baseline_masters_{f}_k16", phases.time_baseline(p, 16)["masters"])
        for name, seconds in ours[f].items():
            facts["speedup"][f"{name}_{f}"] = round((read[f] + base[f]) / (read[f] + seconds), 2)
            facts["partition_only"][f"{name}_{f}"] = round(base[f] / seconds, 2)
        if f == "copart":
            for name in ("EEC", "CVC"):
                x = plan.place(p, name, 16)
                facts["quality"][f"{name}_{f}_k16"] = measures.quality(x).first().asDict()
                for app in ("bfs", "sssp"):
                    seconds, steps = phases.time_app(x, p, app)
                    keep(f"{app}_{name}_{f}_k16", seconds)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "phases": split, "sf": sf} | facts))
    shutil.rmtree(shared, ignore_errors=True)


if __name__ == "__main__":
    main()
