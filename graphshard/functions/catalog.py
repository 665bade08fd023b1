"""The policies by name: every master rule with every edge rule that the survey lists (section 2.2), each also on incoming edges."""

from __future__ import annotations

import inspect

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphshard.functions.rules import BlockEdges, BlockNodes, ByDegree, ByGrid, BySource, Checkerboard, HashNodes, Policy
from graphshard.operators.edges import DegreeHash, Greedy, HighDegreeFirst, Jagged, LeastLoaded, RandomEdge, Windowed
from graphshard.operators.rounds import Affinity, AffinityLoad, Capacity

MASTERS = {"block_nodes": BlockNodes(), "block_edges": BlockEdges(), "hash_nodes": HashNodes(), "affinity": Affinity(), "affinity_load": AffinityLoad(), "ldg": Capacity()}
EDGES = {"by_source": BySource(), "by_degree": ByDegree(), "by_grid": ByGrid(), "checkerboard": Checkerboard(), "jagged": Jagged(), "degree_hash": DegreeHash(), "random_edge": RandomEdge(), "least_loaded": LeastLoaded(), "greedy": Greedy(), "high_degree_first": HighDegreeFirst(), "windowed": Windowed()}
#: name -> (master rule, edge rule)
NAMES = {
    "EEC": ("block_edges", "by_source"), "HVC": ("block_edges", "by_degree"), "CVC": ("block_edges", "by_grid"),
    "NEC": ("block_nodes", "by_source"), "NHC": ("block_nodes", "by_degree"), "NCC": ("block_nodes", "by_grid"),
    "FEC": ("affinity_load", "by_source"), "GVC": ("affinity_load", "by_degree"), "SVC": ("affinity_load", "by_grid"),
    "AEC": ("affinity", "by_source"), "AHC": ("affinity", "by_degree"), "ACC": ("affinity", "by_grid"),
    "BVC": ("block_edges", "checkerboard"), "HEC": ("hash_nodes", "by_source"), "HGC": ("hash_nodes", "by_grid"),
    "JVC": ("block_edges", "jagged"), "DBH": ("block_edges", "degree_hash"), "REC": ("block_edges", "random_edge"), "LLC": ("block_edges", "least_loaded"),
    "GRC": ("block_edges", "greedy"), "HDC": ("block_edges", "high_degree_first"), "LEC": ("ldg", "by_source"),
}


def policy(name: str) -> Policy:
    """A policy of the catalogue; the suffix ``_IN`` reads edges by destination."""
    base, turned = (name[:-3], "in") if name.endswith("_IN") else (name, "out")
    master, edge = NAMES[base]
    return Policy(MASTERS[master], EDGES[edge], turned)


def rule_lines() -> list[tuple[str, int]]:
    """Code lines of each rule, without blank lines and documentation (Q23)."""

    def lines(rule) -> int:
        text = inspect.getsource(type(rule)).split("\n")
        doc = (type(rule).__doc__ or "").count("\n") + 1
        return sum(bool(x.strip()) for x in text) - doc

    return [(name, lines(rule)) for name, rule in [*MASTERS.items(), *EDGES.items()]]


#: A comment of a page, closed or not; the group is its first line break, so that code before and after it stays on lines of its own.
COMMENT = r"<!--(?:[^\n]*?-->|[^\n]*(\n)(?s:.*?)(?:-->|\z)|[^\n]*\z)"


def code_lines(pages: DataFrame) -> DataFrame:
    """Code lines of each page, counted as those of rules are: without blank lines and comments."""
    lines = F.split(F.regexp_replace(F.coalesce("html", F.lit("")), COMMENT, "$1"), "\n", -1)
    return pages.select("page_id", F.size(F.filter(lines, lambda x: x.rlike(r"[^ \t\r\f\x0B]"))).cast("long").alias("lines"))
