"""Sweeps over prefixes as window expressions: many seeds at once, no per-seed loop."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .measures import phi


def sweep_order(ppr: DataFrame, deg: DataFrame, unit: float = 1.0) -> DataFrame:
    """(seed, rank, node, wdeg, mdeg): nodes with a score by score over degree, ties by id."""
    d = deg.select(F.col("u").alias("node"), "wdeg", "mdeg")
    scored = ppr.filter("p > 0").join(d, "node").filter("wdeg > 0").withColumn("ratio", F.round(F.col("p") / F.col("wdeg") / unit, 18))
    rank = F.row_number().over(Window.partitionBy("seed").orderBy(F.desc("ratio"), "node"))
    return scored.select("seed", rank.alias("rank"), "node", "wdeg", "mdeg")


def _profile(order: DataFrame, changes: DataFrame, vol: str, total: DataFrame) -> DataFrame:
    gained = changes.groupBy("seed", "rank").agg(F.sum("d").alias("d"))
    upto = Window.partitionBy("seed").orderBy("rank").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = order.join(gained, ["seed", "rank"], "left").crossJoin(F.broadcast(total))
    rows = rows.select("seed", F.col("rank").alias("k"), "node", F.sum(F.coalesce("d", F.lit(0))).over(upto).alias("cut"), F.sum(vol).over(upto).alias("vol"), "total")
    return rows.select("seed", "k", "node", "cut", "vol", phi(F.col("cut"), F.col("vol"), F.col("total")).alias("phi"))


def sweep_profile(order: DataFrame, w: DataFrame, total: DataFrame | None = None) -> DataFrame:
    """(seed, k, node, cut, vol, phi) by weights: an edge adds at its first end and leaves at its second.

    With ``total`` (the sum of all weights) ``w`` may be the rows of the nodes in ``order`` alone.
    """
    other = order.select("seed", F.col("node").alias("v"), F.col("rank").alias("vrank"))
    ends = order.select("seed", "rank", F.col("node").alias("u")).join(w, "u").join(other, ["seed", "v"], "left")
    d = F.when(F.col("vrank").isNull() | (F.col("vrank") > F.col("rank")), F.col("weight")).otherwise(-F.col("weight"))
    return _profile(order, ends.select("seed", "rank", d.alias("d")), "wdeg", w.agg(F.sum("weight").alias("total")) if total is None else total)


def sweep_profile_motif(order: DataFrame, instances: DataFrame) -> DataFrame:
    """The same by instances (nodes, n): one is cut from its first ranked member until its last, if all are ranked."""
    inst = instances.select(F.monotonically_increasing_id().alias("i"), F.size("nodes").alias("size"), "n", "nodes")
    slots = inst.select("i", "size", "n", F.explode("nodes").alias("node"))
    met = slots.join(order.select("seed", "rank", "node"), "node").groupBy("seed", "i").agg(
        F.min("rank").alias("first"), F.max("rank").alias("last"), F.count("*").alias("held"), F.first("size").alias("size"), F.first("n").alias("n")
    )
    begin = met.select("seed", F.col("first").alias("rank"), F.col("n").alias("d"))
    end = met.filter("held = size").select("seed", F.col("last").alias("rank"), (-F.col("n")).alias("d"))
    return _profile(order, begin.unionByName(end), "mdeg", instances.agg(F.sum(F.size("nodes") * F.col("n")).alias("total")))


def best_prefix(profile: DataFrame, rule: str = "first_local_min", min_size: int = 1, max_size: int | None = None) -> DataFrame:
    """(seed, size, cut, vol, phi) of the chosen prefix; a plateau does not stop the first local minimum."""
    if rule not in ("first_local_min", "global_min"):
        raise ValueError(rule)
    w = Window.partitionBy("seed").orderBy("k")
    inf = F.lit(float("inf"))
    v = profile.withColumn("x", F.coalesce("phi", inf))
    v = v.withColumn("before", F.coalesce(F.lag("x").over(w), inf)).withColumn("after", F.coalesce(F.lead("x").over(w), inf))
    v = v.filter(F.col("phi").isNotNull() & (F.col("k") >= min_size))
    if max_size is not None:
        v = v.filter(F.col("k") <= max_size)
    local = (F.col("x") < F.col("after")) & (F.col("x") <= F.col("before")) if rule == "first_local_min" else F.lit(False)
    row = F.struct(F.col("k").alias("size"), "cut", "vol", "phi")
    best = v.groupBy("seed").agg(F.min(F.when(local, F.struct("k", row.alias("row")))).alias("a"), F.min(F.struct("phi", "k", row.alias("row"))).alias("b"))
    return best.select("seed", F.coalesce("a.row", "b.row").alias("r")).select("seed", "r.*")


def prefix_members(order: DataFrame, best: DataFrame) -> DataFrame:
    """(seed, node, rank) of the chosen prefixes."""
    return order.join(best.select("seed", "size"), "seed").filter(F.col("rank") <= F.col("size")).select("seed", "node", "rank")
