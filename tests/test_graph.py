"""Hand-made eight-vertex golden, invariants, and a plain replica of the rounds."""

import math

import pytest
from pyspark.sql import functions as F

from graphshard.functions.rules import BlockEdges, Grid, Totals, Vertex
from graphshard.operators import apps, baseline, measures
from graphshard.operators.rounds import Affinity, AffinityLoad, assign
from graphshard.plans import partition as plan
from graphshard.sources.fixtures import Graph, kron
from graphshard.streaming.route import route_edges

EDGES = [(0, 1), (0, 2), (0, 3), (1, 2), (2, 0), (3, 4), (3, 5), (4, 5), (5, 6), (6, 7), (7, 0), (7, 4)]


@pytest.fixture(scope="module")
def p(spark):
    e = spark.createDataFrame([(a, b, 1, None) for a, b in EDGES], "src long, dst long, mult long, weight double")
    return plan.profile(Graph(e, 8))


def test_profile(p):
    got = [(r["out_deg"], r["first_edge"]) for r in p.vertices.orderBy("id").collect()]
    assert [d for d, _ in got] == [3, 1, 1, 2, 1, 1, 1, 2]
    assert [f for _, f in got] == [0, 3, 4, 5, 7, 8, 9, 10]


@pytest.mark.parametrize("policy, owners, replication", [
    ("NEC", "000011122333", 2.0), ("NHC", "011011122333", 1.875), ("NCC", "011100023322", 2.125),
    ("EEC", "000011112222", 1.75), ("HVC", "011011112222", 1.625), ("CVC", "011101002223", 2.125),
])
def test_golden_policies(p, policy, owners, replication):
    x = plan.place(p, policy, 4, threshold=2)
    got = {(r["src"], r["dst"]): r["owner"] for r in x.edge_owner.collect()}
    assert "".join(str(got[e]) for e in EDGES) == owners
    q = measures.quality(x).first()
    assert q["replication"] == replication
    moved = {"EEC": 0, "HVC": 2, "CVC": 7}.get(policy)
    assert moved is None or round(q["moved"] * 12) == moved


@pytest.mark.parametrize("k, load, increment, masters", [(2, False, "degree", "01010100"), (4, False, "degree", "01230120"), (2, True, "degree", "00101101"), (2, True, "one", "00101010"), (4, True, "degree", "00123013")])
def test_golden_affinity(p, k, load, increment, masters):
    for rounds in (1, 3):  # one reader: rounds make no difference
        got = assign(p, AffinityLoad() if load else Affinity(), k, readers=1, rounds=rounds, threshold=2, increment=increment)
        assert "".join(str(r["shard"]) for r in got.orderBy("id").collect()) == masters


def test_rounds_follow_their_definition(spark):
    import numpy as np

    p = plan.profile(kron(spark, 7, 4))
    k, readers, rounds = 4, 4, 3
    got = {r["id"]: r["shard"] for r in assign(p, AffinityLoad(), k, readers=readers, rounds=rounds, threshold=30).collect()}
    v = p.vertices.orderBy("id").collect()
    nbrs = {}
    for r in p.edges.collect():
        nbrs.setdefault(r["src"], []).append(r["dst"])
    own, kernel = {}, AffinityLoad(30).kernel(Totals(p.n, p.m, k))
    slices = {r: [x for x in v if x["first_edge"] // math.ceil((p.m + 1) / readers) == r] for r in range(readers)}
    nodes, edges = np.zeros(k), np.zeros(k)
    for t in range(rounds):
        before, new, deltas = dict(own), {}, []
        for xs in slices.values():
            mine, n0, e0 = {}, nodes.copy(), edges.copy()
            for j, x in enumerate(xs):
                if j * rounds // len(xs) != t:
                    continue
                if x["out_deg"] > 30:
                    mine[x["id"]] = x["first_edge"] // math.ceil((p.m + 1) / k)
                    continue
                votes = np.zeros(k)
                for d in nbrs.get(x["id"], []):
                    s = before.get(d, mine.get(d) if d < x["id"] else None)
                    if s is not None:
                        votes[s] += 1
                mine[x["id"]] = kernel.choose(votes, {"nodes": n0, "edges": e0}, x["out_deg"])
            new |= mine
            deltas.append((n0 - nodes, e0 - edges))
        own |= new
        for dn, de in deltas:
            nodes, edges = nodes + dn, edges + de
    assert got == own


def test_invariants(spark):
    p = plan.profile(kron(spark, 8, 6))
    for policy in ("EEC", "HVC", "CVC", "BVC"):
        x = plan.place(p, policy, 8, threshold=20)
        assert x.edge_owner.count() == p.m and x.edge_owner.where("owner < 0 or owner >= 8").count() == 0
        assert plan.edge_counts(x).agg(F.sum("cnt")).first()[0] == p.m
        assert plan.proxies(x).where("is_master").count() == p.n
        if policy == "CVC":
            g = Grid.auto(8)
            assert plan.proxies(x).groupBy("id").count().agg(F.max("count")).first()[0] <= g.rows + g.cols - 1
    one = plan.place(p, "CVC", 1)
    assert measures.quality(one).first()["replication"] == 1.0
    a, b = plan.place(p, "CVC", 7).edge_owner, plan.place(p, "EEC", 7).edge_owner
    assert a.select("src", "dst", "owner").exceptAll(b.select("src", "dst", "owner")).count() == 0


def test_chunked_adjacency_round_trip(p):
    x = plan.place(p, "CVC", 4)
    for layout, a, b in (("csr", "id", "n"), ("csc", "n", "id")):
        rows = plan.adjacency(x, layout, chunk=2).select("id", F.explode("nbrs").alias("n")).select(F.col(a).alias("s"), F.col(b).alias("d")).collect()
        assert sorted((r["s"], r["d"]) for r in rows) == sorted(EDGES)


def test_apps_do_not_depend_on_the_policy(spark):
    g = kron(spark, 7, 3)
    p = plan.profile(g)
    for app in (apps.bfs, apps.sssp):
        runs = [sorted((r["id"], r["value"]) for r in app(plan.place(p, policy, 4), p).collect() if r["value"] is not None) for policy in ("EEC", "CVC")]
        assert runs[0] == runs[1]
    ranks = [{r["id"]: r["value"] for r in apps.pagerank(plan.place(p, policy, 4), p, 20).collect()} for policy in ("EEC", "CVC")]
    assert all(abs(ranks[0][i] - ranks[1][i]) < 1e-9 for i in ranks[0])


def test_offline_baseline_keeps_its_ceilings(spark):
    p = plan.profile(kron(spark, 7, 4))
    got = baseline.offline_lp(p, 4, 2).groupBy("shard").count().collect()
    assert sum(r["count"] for r in got) == p.n and max(r["count"] for r in got) <= math.ceil(1.1 * p.n / 4)


def test_stream_routes_as_batch(spark, p, tmp_path):
    p.edges.select("src", "dst").repartition(3).write.parquet(str(tmp_path / "in"))
    x = plan.place(p, "CVC", 4)
    ms = p.vertices.select("id", "out_deg", BlockEdges().expr(Vertex(F.col("id"), F.col("first_edge"), F.col("out_deg")), Totals(p.n, p.m, 4)).alias("shard"))
    stream = spark.readStream.schema("src long, dst long").parquet(str(tmp_path / "in"))
    q = route_edges(stream, ms, "CVC", x.totals).writeStream.format("memory").queryName("routed").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted(map(tuple, spark.table("routed").select("src", "dst", "owner").collect())) == sorted((r["src"], r["dst"], r["owner"]) for r in x.edge_owner.collect())
