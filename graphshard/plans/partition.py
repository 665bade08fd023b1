"""From a graph and a policy to masters, edge owners, proxies, adjacency rows and files (survey items C6-C9, P1-P7, S1, S6, S10)."""

from __future__ import annotations

import json
import math
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphshard.functions.rules import BlockEdges, BySource, MasterRule, Policy, Totals, Vertex, case_of_cuts
from graphshard.plans.prefix import exclusive_sum
from graphshard.plans.storage import durable
from graphshard.sources.fixtures import Graph


#: Most neighbours of one list.
CHUNK = 1 << 20


class Profile(NamedTuple):
    """vertices(id, out_deg, in_deg, first_edge) of every id 0..n-1, edges(src, dst, mult, weight, out_deg: of the source), the totals, and known cut points."""

    vertices: DataFrame
    edges: DataFrame
    n: int
    m: int
    known: dict


def reverse(g: Graph) -> Graph:
    return Graph(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "mult", "weight"), g.n)


def symmetrize(g: Graph) -> Graph:
    both = g.edges.unionByName(reverse(g).edges)
    return Graph(both.groupBy("src", "dst").agg(F.sum("mult").alias("mult"), F.min("weight").alias("weight")), g.n)


def profile(g: Graph) -> Profile:
    edges = durable(g.edges.select("src", "dst", "mult", "weight", F.count("*").over(Window.partitionBy("src")).alias("out_deg")), "edges")
    ids = edges.sparkSession.range(g.n)
    out = edges.groupBy(F.col("src").alias("id")).agg(F.max("out_deg").alias("out_deg"))
    into = edges.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("in_deg"))
    v = ids.join(out, "id", "left").join(into, "id", "left").select("id", F.coalesce("out_deg", F.lit(0)).cast("long").alias("out_deg"), F.coalesce("in_deg", F.lit(0)).cast("long").alias("in_deg"))
    v = durable(exclusive_sum(v, ["id"], "out_deg", "first_edge"), "vertices")
    return Profile(v, edges, g.n, edges.count(), {})


class Placed(NamedTuple):
    """masters(id, shard) and edge_owner(src, dst, mult, weight, reader, owner, m_src, m_dst) of a policy.

    ``lists``: where a source's edges all stay together on a shard that its id tells, the neighbour lists are those that were read.
    """

    masters: DataFrame
    edge_owner: DataFrame
    totals: Totals
    lists: DataFrame | None = None



def _vertex() -> Vertex:
    return Vertex(*(F.col(x) for x in Vertex._fields))


def _first_ids(p: Profile, block: Column, parts: int, key: tuple) -> list[int]:
    """The least id of each of blocks 1 to parts - 1 of a rule that ascends with ids; empty blocks share the next one's."""
    if key not in p.known:
        found = {r["b"]: r["i"] for r in p.vertices.groupBy(block.alias("b")).agg(F.min("id").alias("i")).collect()}  # a row a block
        cuts, at = [], p.n
        for b in reversed(range(1, parts)):
            at = found.get(b, at)
            cuts.append(at)
        p.known[key] = cuts[::-1]
    return p.known[key]


def shard_of(p: Profile, rule: MasterRule, t: Totals, id_: Column) -> Column | None:
    """The rule as an expression of an id alone, where there is one."""
    if rule.state is not None or rule.sees == "vertex":
        return None
    if rule.sees == "id":
        return rule.expr(Vertex(id_, F.lit(None), F.lit(None)), t)
    return case_of_cuts(id_, _first_ids(p, rule.expr(_vertex(), t), t.k, (type(rule), t.k, repr(vars(rule)))))


def reader_cuts(p: Profile, readers: int, w_node: float = 0.0, w_edge: float = 1.0) -> list[int]:
    """First ids of readers 1 on: consecutive vertices with near-equal shares of the weighted nodes and edges (P1, P1a)."""
    size = math.ceil((w_node * p.n + w_edge * p.m + 1) / readers)
    at = F.col("id") * F.lit(float(w_node)) + F.col("first_edge") * F.lit(float(w_edge))
    block = BlockEdges().expr(_vertex(), Totals(p.n, p.m, readers)) if (w_node, w_edge) == (0, 1) else F.floor(at / size).cast("int")
    return _first_ids(p, block, readers, ("readers", readers, w_node, w_edge))


def masters(p: Profile, rule: MasterRule, k: int, **options) -> DataFrame:
    """(id, shard) of every vertex."""
    t = Totals(p.n, p.m, k)
    if rule.state is None:
        return p.vertices.select("id", rule.expr(_vertex(), t).cast("int").alias("shard"))
    from graphshard.operators.rounds import assign

    return assign(p, rule, k, **options)


def place(p: Profile, policy: str | Policy, k: int, threshold: int = 1000, given: DataFrame | None = None, readers: int | None = None, read_weights: tuple[float, float] = (0.0, 1.0), **options) -> Placed:
    """Edge owners under a policy. ``given``: masters from elsewhere in place of the policy's own (M9).

    Masters that are expressions of ids cost no exchange: they are worked out again wherever an edge needs them. Only tables of masters are joined.
    """
    if isinstance(policy, str):
        from graphshard.functions.catalog import policy as named

        policy = named(policy)
    rule, t = policy.master, Totals(p.n, p.m, k)
    e = p.edges.withColumn("reader", case_of_cuts(F.col("src"), reader_cuts(p, readers or k, *read_weights)))
    ends = [None if given is not None else shard_of(p, rule, t, F.col(end)) for end in ("src", "dst")]
    if given is None and ends[0] is not None:
        ms = masters(p, rule, k)
        e = e.withColumn("m_src", ends[0].cast("int")).withColumn("m_dst", ends[1].cast("int"))
    else:
        of_rounds = {x: options.pop(x) for x in ("rounds", "gamma", "alpha", "increment", "staleness", "hub_updates_state", "doubling") if x in options and rule.state is not None}
        ms = given if given is not None else masters(p, rule, k, threshold=threshold, readers=readers or k, **of_rounds)
        for end in ("src", "dst"):
            e = e.join(ms.select(F.col("id").alias(end), F.col("shard").cast("int").alias(f"m_{end}")), end)
    if policy.edge.needs_totals:
        total = p.vertices.select("id", (F.col("out_deg") + F.col("in_deg")).alias("total"))
        for end in ("src", "dst"):
            e = e.join(total.select(F.col("id").alias(end), F.col("total").alias(f"total_{end}")), end)
    e = policy.edge.owners(e, t, threshold, **options)
    lists = None
    if type(policy.edge) is BySource and given is None and ends[0] is not None and ("lists", CHUNK) in p.known:
        lists = neighbour_lists(p).select(ends[0].cast("int").alias("shard"), F.col("src").alias("id"), "chunk_no", "nbrs")
    return Placed(ms, e.select("src", "dst", "mult", "weight", "reader", "owner", "m_src", "m_dst"), t, lists)


def neighbour_lists(p: Profile, chunk: int = CHUNK) -> DataFrame:
    """(src, chunk_no, nbrs): the graph as rows of sorted lists, made once and kept; what a reader of stored lists starts from."""
    if ("lists", chunk) not in p.known:
        rows = p.edges.select(F.lit(0).alias("shard"), F.col("src").alias("id"), F.col("dst").alias("nbr"))
        made = rows.repartition("id").sortWithinPartitions("id", "nbr").mapInArrow(_lists(chunk), "shard int, id long, chunk_no int, nbrs array<long>")
        p.known["lists", chunk] = durable(made.select(F.col("id").alias("src"), "chunk_no", "nbrs"), "lists")
    return p.known["lists", chunk]


def requested(p: Profile, x: Placed) -> DataFrame:
    """(reader, id): masters that a reader must ask another one for: those of its edges' destinations outside its own slice (S6)."""
    cut = reader_cuts(p, x.totals.k)
    return x.edge_owner.where(case_of_cuts(F.col("dst"), cut) != F.col("reader")).select("reader", F.col("dst").alias("id")).distinct()


def edge_counts(x: Placed) -> DataFrame:
    """What a reader tells each shard before sending: edges per source."""
    return x.edge_owner.groupBy("reader", F.col("owner").alias("shard"), "src").agg(F.count("*").alias("cnt"))


def mirror_requests(x: Placed) -> DataFrame:
    """Destinations that need a mirror on a shard because their master lies elsewhere."""
    return x.edge_owner.where("owner <> m_dst").select("reader", F.col("owner").alias("shard"), "dst").distinct()


def proxies(x: Placed) -> DataFrame:
    """(shard, id, is_master, local_out, local_in) of every copy of a vertex; a master is there even without edges."""
    o = x.edge_owner
    ends = o.select(F.col("owner").alias("shard"), F.col("src").alias("id"), F.lit(1).alias("a"), F.lit(0).alias("b"), F.lit(False).alias("mm"))
    ends = ends.unionByName(o.select(F.col("owner").alias("shard"), F.col("dst").alias("id"), F.lit(0).alias("a"), F.lit(1).alias("b"), F.lit(False).alias("mm")))
    ends = ends.unionByName(x.masters.select("shard", "id", F.lit(0).alias("a"), F.lit(0).alias("b"), F.lit(True).alias("mm")))
    return ends.groupBy("shard", "id").agg(F.max("mm").alias("is_master"), F.sum("a").alias("local_out"), F.sum("b").alias("local_in"))


def _lists(chunk: int):
    """Sorted (shard, id, nbr) rows to (shard, id, chunk_no, nbrs): no list is longer than ``chunk``, and a task holds one batch and one list."""

    def batch(shard, id_, number, sizes, values) -> pa.RecordBatch:
        offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32))
        return pa.RecordBatch.from_arrays([pa.array(shard, pa.int32()), pa.array(id_, pa.int64()), pa.array(number, pa.int32()), pa.ListArray.from_arrays(offsets, pa.array(values, pa.int64()))], names=["shard", "id", "chunk_no", "nbrs"])

    def run(batches):
        held = np.zeros((3, 0), np.int64)
        done = 0  # full lists already given for the vertex that ``held`` begins with
        for b in batches:
            if not b.num_rows:
                continue
            rows = np.concatenate([held, np.stack([c.to_numpy().astype(np.int64) for c in b.columns])], axis=1)
            starts = np.flatnonzero(np.r_[True, (rows[0, 1:] != rows[0, :-1]) | (rows[1, 1:] != rows[1, :-1])])
            size = np.diff(np.r_[starts, rows.shape[1]])
            base = np.zeros(len(starts), np.int64)
            base[0] = done
            # All vertices but the last are whole; of the last one whole lists are given and the rest is kept.
            lists = -(-size // chunk)
            lists[-1] = (size[-1] - 1) // chunk
            owner = np.repeat(np.arange(len(starts)), lists)
            nth = np.arange(len(owner)) - np.repeat(np.cumsum(lists) - lists, lists)
            lengths = np.minimum(chunk, size[owner] - nth * chunk)
            cut = starts[-1] + lists[-1] * chunk
            if len(owner):
                yield batch(rows[0, starts[owner]], rows[1, starts[owner]], base[owner] + nth, lengths, rows[2, :cut])
            held, done = rows[:, cut:], base[-1] + lists[-1]
        if held.shape[1]:
            yield batch(held[0, :1], held[1, :1], [done], [held.shape[1]], held[2])

    return run


def adjacency(x: Placed, layout: str = "csr", chunk: int = CHUNK) -> DataFrame:
    """(shard, id, chunk_no, nbrs): sorted neighbour lists; a hub's list is cut, so no array is longer than ``chunk``. One exchange, or none where lists stay as read."""
    if x.lists is not None and layout == "csr" and chunk == CHUNK:
        return x.lists
    near, far = ("src", "dst") if layout == "csr" else ("dst", "src")
    rows = x.edge_owner.select(F.col("owner").alias("shard"), F.col(near).alias("id"), F.col(far).alias("nbr"))
    return rows.repartition("shard", "id").sortWithinPartitions("shard", "id", "nbr").mapInArrow(_lists(chunk), "shard int, id long, chunk_no int, nbrs array<long>")


def by_shard(x: Placed) -> DataFrame:
    """(shard, src, dst) with every shard whole in one partition: both layouts of it, and one made of the other, then need no exchange."""
    return x.edge_owner.select(F.col("owner").alias("shard"), "src", "dst").repartition(x.totals.k, "shard")


def shard_lists(rows: DataFrame, near: str = "src", far: str = "dst", chunk: int = CHUNK) -> DataFrame:
    """Neighbour lists of rows(shard, src, dst) that lie by shard."""
    return rows.select("shard", F.col(near).alias("id"), F.col(far).alias("nbr")).sortWithinPartitions("shard", "id", "nbr").mapInArrow(_lists(chunk), "shard int, id long, chunk_no int, nbrs array<long>")


def transpose(lists: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """Lists of the other layout, made partition by partition of lists that lie by shard: nothing leaves its shard (P7)."""
    rows = lists.select("shard", F.explode("nbrs").alias("id"), F.col("id").alias("nbr"))
    return rows.sortWithinPartitions("shard", "id", "nbr").mapInArrow(_lists(chunk), "shard int, id long, chunk_no int, nbrs array<long>")


def local_ids(x: Placed) -> DataFrame:
    """Proxies numbered within their shard: masters first, by id (P5). A prefix sum over all proxies less each shard's start; no shard is sorted by one task."""
    rows = proxies(x).withColumn("__rest", (~F.col("is_master")).cast("int")).withColumn("__one", F.lit(1).cast("long"))
    numbered = exclusive_sum(rows, ["shard", "__rest", "id"], "__one", "__at").drop("__one", "__rest")
    start = numbered.groupBy("shard").agg(F.min("__at").alias("__start"))
    return numbered.join(F.broadcast(start), "shard").withColumn("local_id", F.col("__at") - F.col("__start")).drop("__at", "__start")  # k rows


def write_partitions(x: Placed, path: str, policy: str = "", buckets: int = 1, **facts) -> None:
    """``edges/shard=s``, ``proxies/shard=s`` with local ids, and a manifest; a shard is dealt to ``buckets`` tasks (S10)."""
    local = durable(local_ids(x), "proxies")
    a = local.select("shard", F.col("id").alias("src"), F.col("local_id").alias("local_src"))
    b = local.select("shard", F.col("id").alias("dst"), F.col("local_id").alias("local_dst"))
    e = x.edge_owner.select(F.col("owner").alias("shard"), "src", "dst", "weight").join(a, ["shard", "src"]).join(b, ["shard", "dst"])
    parts = x.totals.k * buckets
    for rows, name, order in ((e, "edges", ["src", "dst"]), (local, "proxies", ["local_id"])):
        dealt = rows.repartition(parts, "shard", F.pmod(F.xxhash64(order[0]), F.lit(buckets)))
        dealt.sortWithinPartitions("shard", *order).write.partitionBy("shard").parquet(f"{path}/{name}")
    manifest = json.dumps({"policy": policy, "shards": x.totals.k, "vertices": x.totals.n, "edges": x.totals.m} | facts)
    x.edge_owner.sparkSession.createDataFrame([(manifest,)], "value string").coalesce(1).write.text(f"{path}/manifest")
