"""User rules, cut points, plans without exchange, bounded lists, states and files."""

import json
import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from graphshard import queries
from graphshard.examples.custom_rules import ByOutDegree, FewestEdges, Stripes, WithLowerEnd
from graphshard.functions.catalog import NAMES, policy, rule_lines
from graphshard.functions.rules import BySource, Policy, StateSpec, case_of_cuts
from graphshard.operators import apps, baseline, graphops, measures
from graphshard.operators.rounds import AffinityLoad, Schedule, assign, merged
from graphshard.plans import partition as plan
from graphshard.sources import convert
from graphshard.sources.fixtures import Graph, kron


@pytest.fixture(scope="module")
def p(spark):
    return plan.profile(kron(spark, 7, 5))


def owners(x):
    return {(r["src"], r["dst"]): r["owner"] for r in x.edge_owner.collect()}


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange")


@pytest.mark.parametrize("name", ["EEC", "HVC", "CVC", "NEC", "NHC", "NCC", "BVC", "HEC", "HGC", "REC"])
@pytest.mark.parametrize("k", [4, 128])
def test_pure_policies_place_edges_without_an_exchange(p, name, k):
    assert exchanges(plan.place(p, name, k).edge_owner) == 0


def test_lists_take_one_exchange_and_transposing_none(p):
    x = plan.place(p, "CVC", 4)
    assert exchanges(plan.adjacency(x)) == 1
    rows = plan.by_shard(x)
    there, back = plan.shard_lists(rows), plan.transpose(plan.shard_lists(rows))
    assert exchanges(there) == 1 and exchanges(back) == 1  # dealing edges to shards is the only one
    want = sorted((r["shard"], r["id"], r["nbrs"]) for r in plan.adjacency(x, "csc").collect())
    assert sorted((r["shard"], r["id"], r["nbrs"]) for r in back.collect()) == want


@pytest.mark.parametrize("cuts", [[], [5], [0, 0, 3], list(range(10, 500, 7)), sorted(random.Random(2).choices(range(3000), k=40)), [100] * 60 + [2900], [*range(40), *range(1_000_000, 1_000_040)]])
def test_cut_points(spark, cuts):
    xs = sorted({*range(0, 3001, 13), *cuts, *(c - 1 for c in cuts if c), 5_000_000})
    got = spark.createDataFrame([(x,) for x in xs], "x long").select("x", case_of_cuts(F.col("x"), cuts).alias("n")).collect()
    assert {r["x"]: r["n"] for r in got} == {x: sum(c <= x for c in cuts) for x in xs}


def test_lists_that_stay_as_read(p):
    want = sorted((r["shard"], r["id"], r["chunk_no"], r["nbrs"]) for r in plan.adjacency(plan.place(p, "EEC", 4)).collect())
    plan.neighbour_lists(p)
    rows = plan.adjacency(plan.place(p, "EEC", 4))
    assert exchanges(rows) == 0 and sorted((r["shard"], r["id"], r["chunk_no"], r["nbrs"]) for r in rows.collect()) == want
    p.known.clear()


def test_lists_are_never_longer_than_a_chunk(spark):
    star = [(0, i) for i in range(1, 1001)] + [(1, 5), (2, 6), (2, 7)]
    p = plan.profile(Graph(spark.createDataFrame([(a, b, 1, None) for a, b in star], "src long, dst long, mult long, weight double"), 1001))
    rows = plan.adjacency(plan.place(p, "EEC", 4), chunk=100).collect()
    hub = sorted((r["chunk_no"], r["nbrs"]) for r in rows if r["id"] == 0)
    assert [n for n, _ in hub] == list(range(10)) and [x for _, n in hub for x in n] == list(range(1, 1001))
    assert all(len(r["nbrs"]) <= 100 for r in rows) and sum(len(r["nbrs"]) for r in rows) == len(star)


def test_custom_rules_are_placed_and_replayed(p):
    x = plan.place(p, Policy(Stripes(8), WithLowerEnd()), 4)
    assert all(o == min(e) // 8 % 4 for e, o in owners(x).items()) and exchanges(x.edge_owner) == 0
    deg = {r["id"]: r["out_deg"] for r in p.vertices.collect()}
    assert all(o == deg[e[0]] % 4 for e, o in owners(plan.place(p, Policy(ByOutDegree(), BySource()), 4)).items())
    for rule in (FewestEdges(), AffinityLoad(10)):  # the same arguments, the same answer
        runs = [sorted(map(tuple, assign(p, rule, 4, rounds=3).collect())) for _ in range(2)]
        assert runs[0] == runs[1]


def test_a_rule_with_history_by_hand(p):
    deg = [r["out_deg"] for r in p.vertices.orderBy("id").collect()]
    load, want = [0] * 3, []
    for d in deg:
        s = load.index(min(load))
        load[s] += d
        want.append(s)
    for rounds in (1, 4):
        assert [r["shard"] for r in assign(p, FewestEdges(), 3, readers=1, rounds=rounds).orderBy("id").collect()] == want


@pytest.mark.parametrize("most", [1 << 20, 20])
def test_rounds_that_double(p, most):
    s = Schedule(p, 3, 5, most, doubling=True)
    rows = p.vertices.select("id", s.reader(F.col("id")).alias("reader"), s.round(F.col("id")).alias("round")).collect()
    for reader, (start, held) in enumerate(zip(s.starts, s.held, strict=True)):
        got = [r["round"] for r in sorted(rows, key=lambda r: r["id"]) if r["reader"] == reader]
        head = min(held, most)
        want = [(j * 31 // head + 1).bit_length() - 1 if j < head else 5 + (j - head) // most for j in range(held)]
        assert got == want and got == sorted(got) and (not got or max(got) < s.rounds)
        assert all(got.count(r) <= most for r in got)
    deg = [r["out_deg"] for r in p.vertices.orderBy("id").collect()]
    assert [r["shard"] for r in assign(p, FewestEdges(), 3, readers=1, rounds=5, most=most, doubling=True).orderBy("id").collect()] == by_hand(deg)


def by_hand(deg):
    load, out = [0] * 3, []
    for d in deg:
        out.append(load.index(min(load)))
        load[out[-1]] += d
    return out


def test_states_are_merged_as_declared():
    spec = StateSpec({"a": "sum", "b": "max", "c": "min"})
    start = {"a": np.array([1.0, 2.0]), "b": np.array([1.0, 2.0]), "c": np.array([1.0, 2.0])}
    ends = [{"a": np.array([3.0, 2.0]), "b": np.array([0.0, 5.0]), "c": np.array([0.0, 5.0])}, {"a": np.array([2.0, 4.0]), "b": np.array([4.0, 1.0]), "c": np.array([4.0, 1.0])}]
    got = merged(spec, start, ends)
    assert got["a"].tolist() == [4, 4] and got["b"].tolist() == [4, 5] and got["c"].tolist() == [0, 1]
    with pytest.raises(ValueError):
        StateSpec({"a": "mean"})


def test_hubs_may_update_the_state_and_state_may_be_stale(p):
    base = {r["id"]: r["shard"] for r in assign(p, AffinityLoad(5), 4, rounds=4).collect()}
    for options in ({"hub_updates_state": True}, {"staleness": 2}):
        got = {r["id"]: r["shard"] for r in assign(p, AffinityLoad(5), 4, rounds=4, **options).collect()}
        assert got.keys() == base.keys()
    assert len({tuple(sorted(map(tuple, assign(p, AffinityLoad(5), 4, rounds=1, staleness=s).collect()))) for s in (0, 1)}) == 1


def test_every_policy_reads_both_ways(spark, p):
    assert len(NAMES) == 22 and policy("SVC_IN").orientation == "in" and all(n > 0 for _, n in rule_lines())


def test_code_lines_of_pages(spark, tmp_path):
    pages = {1: ("a\n\n \t\nb <!-- x --> c", 2), 2: ("a <!-- x\ny\n--> b\n<!-- z -->", 2), 3: (None, 0), 4: ("", 0), 5: ("a\n<!-- open\nb", 1), 6: ("<!-- a\n<!-- b --> c\nd", 2), 7: ("a<!-- b", 1)}
    spark.createDataFrame([(i, html) for i, (html, _) in pages.items()], "page_id long, html string").coalesce(1).write.parquet(str(tmp_path / "pages.parquet"))
    assert {tuple(r) for r in queries.queries()["rule_lines"](spark, str(tmp_path)).collect()} == {(i, n) for i, (_, n) in pages.items()}
    duckdb.sql(f"CREATE OR REPLACE TEMP VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    assert set(duckdb.sql(queries.oracle_sql()["rule_lines"]).fetchall()) == {(i, n) for i, (_, n) in pages.items()}


def test_files_keep_edges_ids_and_facts(spark, p, tmp_path):
    x = plan.place(p, "CVC", 4)
    plan.write_partitions(x, str(tmp_path / "out"), "CVC", buckets=2, threshold=9)
    e = spark.read.parquet(str(tmp_path / "out/edges"))
    assert {(r["src"], r["dst"]): r["shard"] for r in e.collect()} == owners(x)
    ids = spark.read.parquet(str(tmp_path / "out/proxies")).collect()
    for shard in range(4):
        own = sorted((r["local_id"], not r["is_master"], r["id"]) for r in ids if r["shard"] == shard)
        assert [o[0] for o in own] == list(range(len(own))) and [o[1:] for o in own] == sorted(o[1:] for o in own)
    known = {(r["shard"], r["id"]): r["local_id"] for r in ids}
    assert all(known[r["shard"], r["src"]] == r["local_src"] and known[r["shard"], r["dst"]] == r["local_dst"] for r in e.collect())
    assert json.loads(spark.read.text(str(tmp_path / "out/manifest")).first()[0]) == {"policy": "CVC", "shards": 4, "vertices": p.n, "edges": p.m, "threshold": 9}


def test_edge_lists_and_blocks(spark, p, tmp_path):
    edges = sorted((r["src"], r["dst"]) for r in p.edges.collect())
    spark.createDataFrame(edges, "src long, dst long").write.csv(str(tmp_path / "csv"), sep="\t")
    (tmp_path / "list.txt").write_text("# a comment\n1 2 0.5\n 3\t4\nnot numbers\n5\n")
    assert sorted(tuple(r)[:2] for r in convert.read_edges(spark, str(tmp_path / "csv"), sep="\t").collect()) == edges
    assert sorted(map(tuple, convert.read_edges(spark, str(tmp_path / "list.txt"), "text").fillna(0.0).collect())) == [(1, 2, 0.5), (3, 4, 0.0)]
    blocks = convert.edge_list_to_csr(p.edges, 50)
    assert all(len(r["targets"]) <= 50 for r in blocks.collect())
    assert sorted(map(tuple, convert.csr_to_edge_list(blocks).collect())) == edges
    assert sorted((d, s) for s, d in map(tuple, convert.csr_to_edge_list(convert.csr_to_csc(blocks, 50)).collect())) == edges
    spark.dataSource.register(convert.BinaryCsr)
    convert.write_binary(edges, p.n, str(tmp_path / "g.bin"))
    got = spark.read.format("graphshard_csr").option("readers", 3).load(str(tmp_path / "g.bin"))
    assert got.rdd.getNumPartitions() == 3 and sorted(map(tuple, got.collect())) == edges


def test_baselines_place_every_vertex(spark, p):
    for ms in (baseline.offline_lp(p, 4, 2, hashed=True, refine=1), baseline.multilevel(p, 4, 2, 1)):
        got = ms.collect()
        assert sorted(r["id"] for r in got) == list(range(p.n)) and {r["shard"] for r in got} <= set(range(4))


def test_apps_agree_with_a_run_without_partitions(spark, p):
    x = plan.place(p, "CVC", 4)
    assert tuple(apps.verify(apps.bfs(x, p), apps.plain_least(p, apps._from_source(p, None), F.lit(1.0))).first()) == (0, 0.0)
    assert tuple(apps.verify(apps.pagerank(x, p, 5, 0.0), apps.plain_pagerank(p, 5)).first()) == (0, 0.0)
    run = apps.bfs_run(x, p, measured=True)
    assert run.steps[0][1] == 1 and all(s[4] >= 1 for s in run.steps if s[3])


def test_triangles_and_cores_by_hand(spark):
    e = spark.createDataFrame([(0, 1), (1, 2), (2, 0), (2, 3), (3, 0), (3, 4), (4, 4), (1, 0)], "src long, dst long")
    assert graphops.triangle_count(e).first()[0] == 2
    assert sorted(map(tuple, graphops.kcore(e, 2).collect())) == [(0, 3), (1, 2), (2, 3), (3, 2)]


def test_measures_of_an_edge_cut(p):
    x = plan.place(p, "EEC", 4)
    assert measures.violations(x, "edge_cut").count() == 0 and measures.partners(x).count() == 0
    h = {r["mirrors"]: r["vertices"] for r in measures.mirror_histogram(x).collect()}
    assert sum(h.values()) == p.n and sum(k * v for k, v in h.items()) == sum(r["mirrors"] for r in measures.mirrors_by_shard(x).collect())
