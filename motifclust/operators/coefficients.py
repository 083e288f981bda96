"""Clustering coefficients of any clique order."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .cliques import clique_degrees
from .graph import Graph, degrees


def local_clustering(g: Graph, order: int = 2) -> DataFrame:
    """(node, cliques, next_cliques, wedges, coef) of every node that has an edge; coef is null without a wedge."""
    g = g.undirected()
    deg = degrees(g)
    low = deg.select("node", F.col("deg").alias("cliques")) if order == 2 else clique_degrees(g, order)
    high = clique_degrees(g, order + 1).withColumnRenamed("cliques", "next_cliques")
    out = deg.join(low, "node", "left").join(high, "node", "left")
    out = out.select("node", "deg", F.coalesce("cliques", F.lit(0)).alias("cliques"), F.coalesce("next_cliques", F.lit(0)).alias("next_cliques"))
    wedges = F.col("cliques") * (F.col("deg") - order + 1)
    out = out.select("node", "cliques", "next_cliques", F.greatest(wedges, F.lit(0)).cast("long").alias("wedges"))
    return out.withColumn("coef", F.when(F.col("wedges") > 0, order * F.col("next_cliques") / F.col("wedges")))


def clustering_coefficient(g: Graph, order: int = 2) -> DataFrame:
    """One row (order, cliques_next, wedges, coef) of the whole graph."""
    s = local_clustering(g, order).agg(F.coalesce(F.sum("next_cliques"), F.lit(0)).alias("k"), F.coalesce(F.sum("wedges"), F.lit(0)).alias("wedges"))
    return s.select(
        F.lit(order).alias("order"), F.expr(f"k div {order + 1}").alias("cliques_next"), "wedges", F.when(F.col("wedges") > 0, order * F.col("k") / F.col("wedges")).alias("coef")
    )


def wedge_distribution(g: Graph, order: int = 2) -> DataFrame:
    """(node, share, coef): the share of wedges centred at a node; the weighted mean of coef is the global value."""
    local = local_clustering(g, order).filter("wedges > 0")
    total = local.agg(F.sum("wedges").alias("t"))
    return local.crossJoin(F.broadcast(total)).select("node", (F.col("wedges") / F.col("t")).alias("share"), "coef")
