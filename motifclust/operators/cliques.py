"""Clique listing along a degree ordering."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import materialize
from .graph import Graph


def _ordered(g: Graph) -> DataFrame:
    """(a, b, kb): oriented edges with the order key (degree) of the head, written once."""
    return materialize(g.oriented().select("a", "b", "ka", "kb"), "oriented")


def _after(k1: str, n1: str, k2: str, n2: str) -> str:
    return f"({k1} < {k2} OR ({k1} = {k2} AND {n1} < {n2}))"


def list_cliques(g: Graph, size: int, method: str = "join") -> DataFrame:
    """(v1..v_size) in the ordering; every clique once.

    ``join`` extends a clique by an out-neighbour of its last member and closes it by
    semi-joins; ``intersect`` keeps the common out-neighbours as a sorted array.
    """
    if size == 1:
        return g.nodes.select(F.col("node").alias("v1"))
    e = _ordered(g)
    if size == 2:
        return e.select(F.col("a").alias("v1"), F.col("b").alias("v2"))
    if method == "intersect":
        return _by_intersection(e, size)
    out = e.select(F.col("a").alias("v1"), F.col("b").alias("v2"))
    for k in range(3, size + 1):
        step = e.select(F.col("a").alias(f"v{k - 1}"), F.col("b").alias(f"v{k}"))
        out = out.join(step, f"v{k - 1}")
        for j in range(k - 2, 0, -1):
            out = out.join(e.select(F.col("a").alias(f"v{j}"), F.col("b").alias(f"v{k}")), [f"v{j}", f"v{k}"], "left_semi")
        out = out.select(*(f"v{i}" for i in range(1, k + 1)))
    return out


def _by_intersection(e: DataFrame, size: int) -> DataFrame:
    # out-lists are at most sqrt(2m) long by the ordering
    lists = e.groupBy("a").agg(F.sort_array(F.collect_list(F.struct(F.col("kb").alias("k"), F.col("b").alias("n")))).alias("out"))
    lists = lists.select("a", F.transform("out", lambda x: x["n"]).alias("out"))
    at = lambda c: lists.select(F.col("a").alias(c), F.col("out").alias(f"o_{c}"))
    out = e.select(F.col("a").alias("v1"), F.col("b").alias("v2")).join(at("v1"), "v1").join(at("v2"), "v2")
    out = out.select("v1", "v2", F.array_intersect("o_v1", "o_v2").alias("common"))
    for k in range(3, size + 1):
        names = [f"v{i}" for i in range(1, k)]
        if k == size:
            return out.select(*names, F.explode("common").alias(f"v{k}"))
        grown = out.select(*names, "common", F.explode("common").alias(f"v{k}")).join(at(f"v{k}"), f"v{k}")
        out = grown.select(*names, f"v{k}", F.array_intersect("common", f"o_v{k}").alias("common"))
    return out


def columns_of(size: int) -> list[str]:
    return [f"v{i}" for i in range(1, size + 1)]


def sorted_cliques(cliques: DataFrame, size: int) -> DataFrame:
    """The same rows with members in ascending order."""
    s = F.array_sort(F.array(*columns_of(size)))
    return cliques.select(s.alias("s")).select(*(F.col("s")[i].alias(f"v{i + 1}") for i in range(size)))


def clique_degrees(g: Graph, size: int, cliques: DataFrame | None = None) -> DataFrame:
    """(node, cliques): how many cliques of ``size`` hold a node (nodes of none are left out)."""
    c = list_cliques(g, size) if cliques is None else cliques
    return c.select(F.explode(F.array(*columns_of(size))).alias("node")).groupBy("node").agg(F.count("*").alias("cliques"))


def clique_subset_counts(g: Graph, size: int, subset: int, cliques: DataFrame | None = None) -> DataFrame:
    """(s1..s_subset, n): how many cliques of ``size`` hold each set of ``subset`` nodes, ascending."""
    c = sorted_cliques(list_cliques(g, size) if cliques is None else cliques, size)
    sets = F.array(*(F.struct(*(F.col(f"v{i + 1}").alias(f"s{j + 1}") for j, i in enumerate(pick))) for pick in combinations(range(size), subset)))
    return c.select(F.explode(sets).alias("x")).select("x.*").groupBy(*(f"s{j + 1}" for j in range(subset))).agg(F.count("*").alias("n"))
