"""The rules for users of SQL (survey 2.11): native functions, an aggregate, and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_NATIVE = {
    "gs_block_nodes(id BIGINT, n BIGINT, k INT) RETURNS INT": "cast(floor(id / ceil(n / k)) as int)",
    "gs_block_edges(first_edge BIGINT, m BIGINT, k INT) RETURNS INT": "cast(floor(first_edge / ceil((m + 1) / k)) as int)",
    "gs_grid_owner(ms INT, md INT, cols INT) RETURNS INT": "cast(floor(ms / cols) * cols + md % cols as int)",
    "gs_hybrid_owner(ms INT, md INT, out_deg BIGINT, threshold BIGINT) RETURNS INT": "if(out_deg > threshold, md, ms)",
}


def _argmax(shard: pd.Series, votes: pd.Series) -> int:
    best = votes.max()
    return int(shard[votes == best].min())


class KronEdges:
    """``gs_kron_edges(scale, edge_factor, seed)``: endpoints of recursive-matrix edges, repeats and loops included; for small graphs, since one task makes them."""

    def eval(self, scale: int, edge_factor: int, seed: int) -> Iterator[tuple[int, int]]:
        import numpy as np

        rng = np.random.default_rng(seed)
        for _ in range(edge_factor << scale):
            q = rng.choice(4, size=scale, p=(0.57, 0.19, 0.19, 0.05))
            bits = 1 << np.arange(scale)
            yield int((bits * (q >> 1)).sum()), int((bits * (q & 1)).sum())


class PartitionTable:
    """``gs_partition(TABLE(edges), n, k, policy)``: owners under policies whose masters are id arithmetic (NEC, NCC, HEC, HGC); rows pass through Python, so the native
    functions above are the way for large graphs."""

    def eval(self, row, n: int, k: int, policy: str) -> Iterator[tuple[int, int, int]]:
        from graphshard.functions.rules import Grid

        size = max(1, -(-n // k))
        ms, md = (x // size if policy[0] == "N" else x % k for x in (row["src"], row["dst"]))
        cols = Grid.auto(k).cols
        yield row["src"], row["dst"], ms if policy.endswith("EC") else ms // cols * cols + md % cols


def register(spark: SparkSession) -> None:
    """Makes the functions known to a session."""
    for head, body in _NATIVE.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udf.register("gs_argmax_votes", F.pandas_udf(_argmax, "int"))
    spark.udtf.register("gs_kron_edges", F.udtf(KronEdges, returnType="src long, dst long"))
    spark.udtf.register("gs_partition", F.udtf(PartitionTable, returnType="src long, dst long, owner int"))


def views(tables: dict[str, DataFrame]) -> None:
    """Temporary views, by name."""
    for name, df in tables.items():
        df.createOrReplaceTempView(name)
