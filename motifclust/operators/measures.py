"""Cut, volume and conductance of many node sets at once, by edges, weights or motif instances."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import Graph
from .motifs import Mixture, Motif
from .weights import motif_instances, motif_weights


def phi(cut: Column, vol: Column, total: Column) -> Column:
    """Conductance, null where a side has no volume."""
    side = F.least(vol, total - vol)
    return F.when(side > 0, cut / side)


def conductance(w: DataFrame, clusters: DataFrame, set_col: str = "seed") -> DataFrame:
    """(set, size, cut, vol, total, phi) by weights (u, v, weight) in both directions."""
    m = clusters.select(F.col(set_col), F.col("node")).distinct()
    inside = m.withColumnRenamed("node", "u")
    ends = w.join(inside, "u")
    other = m.select(F.col(set_col).alias("__s"), F.col("node").alias("__v"))
    both = ends.join(other, (ends[set_col] == F.col("__s")) & (ends["v"] == F.col("__v")), "left")
    sums = both.groupBy(set_col).agg(
        F.sum(F.when(F.col("__v").isNull(), F.col("weight")).otherwise(0)).alias("cut"), F.sum("weight").alias("vol")
    )
    size = m.groupBy(set_col).agg(F.count("*").alias("size"))
    total = w.agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("total"))
    out = size.join(sums, set_col, "left").crossJoin(F.broadcast(total))
    out = out.select(set_col, "size", F.coalesce("cut", F.lit(0)).alias("cut"), F.coalesce("vol", F.lit(0)).alias("vol"), "total")
    return out.withColumn("phi", phi(F.col("cut"), F.col("vol"), F.col("total")))


def edge_conductance(g: Graph, clusters: DataFrame, set_col: str = "seed") -> DataFrame:
    return conductance(motif_weights(g, Motif.edge()), clusters, set_col)


def motif_conductance(instances: DataFrame, clusters: DataFrame, set_col: str = "seed") -> DataFrame:
    """The same measures by instances (nodes, n): exact for patterns of any size."""
    inst = instances.select(F.monotonically_increasing_id().alias("i"), "nodes", "n")
    slots = inst.select("i", F.size("nodes").alias("k"), "n", F.explode("nodes").alias("node"))
    m = clusters.select(F.col(set_col), F.col("node")).distinct()
    held = slots.join(m, "node").groupBy(set_col, "i").agg(F.count("*").alias("held"), F.first("k").alias("k"), F.first("n").alias("n"))
    sums = held.groupBy(set_col).agg(F.sum(F.when(F.col("held") < F.col("k"), F.col("n")).otherwise(0)).alias("cut"), F.sum(F.col("held") * F.col("n")).alias("vol"))
    size = m.groupBy(set_col).agg(F.count("*").alias("size"))
    total = instances.agg(F.coalesce(F.sum(F.size("nodes") * F.col("n")), F.lit(0)).alias("total"))
    out = size.join(sums, set_col, "left").crossJoin(F.broadcast(total))
    out = out.select(set_col, "size", F.coalesce("cut", F.lit(0)).alias("cut"), F.coalesce("vol", F.lit(0)).alias("vol"), "total")
    return out.withColumn("phi", phi(F.col("cut"), F.col("vol"), F.col("total")))


def motif_conductance_by_weights(w: DataFrame, clusters: DataFrame, set_col: str = "seed") -> DataFrame:
    """For patterns of three nodes the weighted measures halve into the motif's."""
    out = conductance(w, clusters, set_col)
    return out.select(set_col, "size", *(F.expr(f"{c} div 2").alias(c) for c in ("cut", "vol", "total")), "phi")


def compare_conductance(g: Graph, motif: Motif | Mixture, clusters: DataFrame, set_col: str = "seed") -> DataFrame:
    """(set, size, edge_phi, motif_phi, gap)."""
    e = edge_conductance(g, clusters, set_col).select(set_col, "size", F.col("phi").alias("edge_phi"))
    m = motif_conductance(motif_instances(g, motif), clusters, set_col).select(set_col, F.col("phi").alias("motif_phi"))
    return e.join(m, set_col).withColumn("gap", F.col("edge_phi") - F.col("motif_phi"))


def phi_properties(g: Graph, clusters: DataFrame, set_col: str = "seed") -> DataFrame:
    """(set, phi, complement_phi, ok): within 0..1 and equal to the complement's."""
    mine = edge_conductance(g, clusters, set_col).select(set_col, "phi")
    sets = clusters.select(set_col).distinct()
    rest = sets.crossJoin(g.nodes).join(clusters.select(set_col, "node"), [set_col, "node"], "left_anti")
    other = edge_conductance(g, rest, set_col).select(set_col, F.col("phi").alias("complement_phi"))
    out = mine.join(other, set_col, "left")
    return out.withColumn("ok", F.col("phi").isNull() | ((F.col("phi") >= 0) & (F.col("phi") <= 1) & (F.abs(F.col("phi") - F.col("complement_phi")) < 1e-12)))
