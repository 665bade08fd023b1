"""Streams: late edges, repeats, joins of streams, and history over micro-batches with a restart."""

from datetime import datetime, timedelta

from pyspark.sql import functions as F

from graphshard.functions.rules import Totals
from graphshard.operators.rounds import Affinity, assign
from graphshard.plans import partition as plan
from graphshard.sources.fixtures import kron
from graphshard.streaming import route

T = datetime(2024, 1, 1, 12)


def at(minutes):
    return T + timedelta(minutes=minutes)


def memory(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()


def test_late_edges_are_kept_apart(spark, tmp_path):
    schema = "src long, dst long, ts timestamp"
    source, out, ck = str(tmp_path / "in"), str(tmp_path / "out"), str(tmp_path / "ck")

    def run():
        route.split_late(spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(source), out, 600, ck).awaitTermination()

    for rows in ([(1, 2, at(0)), (1, 3, at(30))], [(2, 3, at(25)), (2, 4, at(5))], [(9, 9, at(19)), (9, 8, at(21))]):  # each batch after a restart
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(source)
        run()
    got = {name: sorted((r["src"], r["dst"]) for r in spark.read.parquet(f"{out}/{name}").collect()) for name in ("on_time", "late")}
    assert got == {"on_time": [(1, 2), (1, 3), (2, 3), (9, 8)], "late": [(2, 4), (9, 9)]}


def test_windows_repeats_and_joins_of_streams(spark, tmp_path):
    rows = [(1, 2, 0, at(0)), (1, 2, 0, at(1)), (1, 3, 1, at(20)), (4, 5, 1, at(70))]
    spark.createDataFrame(rows, "src long, dst long, owner int, ts timestamp").coalesce(1).write.parquet(str(tmp_path / "in"))

    def stream():
        return spark.readStream.schema("src long, dst long, owner int, ts timestamp").parquet(str(tmp_path / "in"))

    memory(route.windowed_load(stream(), slide="30 minutes"), "sliding", "complete")
    assert spark.table("sliding").agg(F.sum("edges")).first()[0] == 8  # each edge lies in two windows
    memory(route.session_load(stream()), "sessions", "complete")
    assert sorted(r["edges"] for r in spark.table("sessions").collect()) == [1, 1, 2]
    memory(route.first_edges(stream()), "firsts")
    assert spark.table("firsts").count() == 3
    a = stream().select(F.col("src").alias("key"), "src", "ts")
    b = stream().select(F.col("src").alias("key"), "dst", "ts")
    memory(route.followed(a, b, "10 minutes"), "joined")
    assert sorted((r["src"], r["dst"]) for r in spark.table("joined").collect()) == [(1, 2), (1, 2), (1, 2), (1, 3), (4, 5)]


def test_history_over_batches_equals_rounds(spark, tmp_path):
    p = plan.profile(kron(spark, 6, 4))
    k, batches = 3, 4
    rows = p.vertices.join(p.edges.groupBy(F.col("src").alias("id")).agg(F.collect_list("dst").alias("nbrs")), "id", "left").select("id", "out_deg", F.coalesce("nbrs", F.array().cast("array<long>")).alias("nbrs"))
    source, out = str(tmp_path / "in"), str(tmp_path / "out")
    for b in range(batches):
        rows.where(F.floor(F.col("id") * batches / p.n) == b).coalesce(1).write.mode("append").parquet(source)
        stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(source)
        route.route_by_history(stream, Affinity(), Totals(p.n, p.m, k), out, str(tmp_path / "ck")).awaitTermination()
    got = sorted((r["id"], r["shard"]) for r in spark.read.parquet(f"{out}/masters").where("id is not null").collect())
    assert got == sorted(map(tuple, assign(p, Affinity(), k, readers=1, rounds=batches).collect()))
