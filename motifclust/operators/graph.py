"""Simple graphs as DataFrames, and what every other operator needs to know of them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components


@dataclass(frozen=True)
class Graph:
    """``edges`` (src, dst): src < dst if undirected, arcs otherwise; ``nodes`` (node), isolated ones included."""

    edges: DataFrame
    nodes: DataFrame
    directed: bool = False

    @staticmethod
    def from_edges(df: DataFrame, src: str = "src", dst: str = "dst", directed: bool = False, nodes: DataFrame | None = None) -> Graph:
        """A simple graph from any pairs: loops, repeats and pairs with a null end go."""
        pairs = df.select(F.col(src).cast("long").alias("a"), F.col(dst).cast("long").alias("b")).filter("a IS NOT NULL AND b IS NOT NULL AND a != b")
        if not directed:
            pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        edges = pairs.toDF("src", "dst").distinct()
        found = edges.select(F.explode(F.array("src", "dst")).alias("node"))
        if nodes is not None:
            found = found.union(nodes.select(F.col(nodes.columns[0]).cast("long").alias("node")).filter("node IS NOT NULL"))
        return Graph(edges, found.distinct(), directed)

    def undirected(self) -> Graph:
        """Every arc as an edge."""
        return Graph.from_edges(self.edges, nodes=self.nodes) if self.directed else self

    def both_ways(self) -> DataFrame:
        """(u, v) in both directions of an undirected graph."""
        e = self.undirected().edges
        return e.select(F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v")), F.struct(F.col("dst").alias("u"), F.col("src").alias("v")))).alias("x")).select("x.*")

    def oriented(self) -> DataFrame:
        """(a, b, ka, kb): each edge from its end of lower (degree, id); bounds out-degrees by the square root of 2m."""
        deg = degrees(self)
        e = self.undirected().edges
        e = e.join(deg.select(F.col("node").alias("src"), F.col("deg").alias("ds")), "src").join(deg.select(F.col("node").alias("dst"), F.col("deg").alias("dd")), "dst")
        s, d = F.struct(F.col("ds").alias("k"), F.col("src").alias("n")), F.struct(F.col("dd").alias("k"), F.col("dst").alias("n"))
        low, high = F.least(s, d), F.greatest(s, d)
        return e.select(low.alias("x"), high.alias("y")).select(F.col("x.n").alias("a"), F.col("y.n").alias("b"), F.col("x.k").alias("ka"), F.col("y.k").alias("kb"))


def degrees(g: Graph, with_isolated: bool = False) -> DataFrame:
    """(node, deg) of the undirected graph."""
    out = g.both_ways().groupBy(F.col("u").alias("node")).agg(F.count("*").alias("deg"))
    return g.nodes.join(out, "node", "left").select("node", F.coalesce("deg", F.lit(0)).alias("deg")) if with_isolated else out


def ego_members(g: Graph) -> DataFrame:
    """(center, member): every node with its neighbours and itself."""
    return g.both_ways().select(F.col("u").alias("center"), F.col("v").alias("member")).union(g.nodes.select("node", "node"))


def adjacency(w: DataFrame) -> DataFrame:
    """(u, neighbors) of a weighted graph, sorted; a row is as long as a node's degree."""
    return w.groupBy("u").agg(F.array_sort(F.collect_list(F.struct("v", "weight"))).alias("neighbors"))


def induced_subgraph(g: Graph, nodes: DataFrame) -> Graph:
    keep = nodes.select(F.col(nodes.columns[0]).alias("node")).distinct()
    edges = g.edges.join(keep.withColumnRenamed("node", "src"), "src", "left_semi").join(keep.withColumnRenamed("node", "dst"), "dst", "left_semi")
    return Graph(edges.select("src", "dst"), g.nodes.join(keep, "node", "left_semi"), g.directed)


def node_components(g: Graph) -> DataFrame:
    """(node, component) with isolated nodes as their own component."""
    found = connected_components(g.undirected().edges)
    return g.nodes.join(found, "node", "left").select("node", F.coalesce("component", "node").alias("component"))


def largest_component(g: Graph) -> Graph:
    """The component with most nodes; of equals the one with the least node."""
    parts = node_components(g)
    best = parts.groupBy("component").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "component").limit(1)
    return induced_subgraph(g, parts.join(best, "component", "left_semi").select("node"))


def graph_summary(g: Graph) -> DataFrame:
    """One row: nodes, edges (arcs if directed), largest and mean degree of the undirected graph."""
    n, m = g.nodes.agg(F.count("*").alias("nodes")), g.edges.agg(F.count("*").alias("edges"))
    d = degrees(g, True).agg(F.max("deg").alias("max_degree"), F.avg("deg").alias("mean_degree"))
    return n.crossJoin(m).crossJoin(d)
