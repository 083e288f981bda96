"""How well clusters recover known communities, and which seeds are better."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def set_scores(clusters: DataFrame, communities: DataFrame, seed_inside: bool = True) -> DataFrame:
    """(seed, community, overlap, precision, recall, f1) of sets (seed, node) against (community, node)."""
    c, t = clusters.select("seed", "node").distinct(), communities.select("community", "node").distinct()
    n_set = c.groupBy("seed").agg(F.count("*").alias("ns"))
    n_true = t.groupBy("community").agg(F.count("*").alias("nt"))
    both = c.join(t, "node").groupBy("seed", "community").agg(F.count("*").alias("overlap"))
    if seed_inside:
        both = both.join(t.select("community", F.col("node").alias("seed")), ["seed", "community"], "left_semi")
    both = both.join(n_set, "seed").join(n_true, "community")
    return both.select(
        "seed", "community", "overlap", (F.col("overlap") / F.col("ns")).alias("precision"), (F.col("overlap") / F.col("nt")).alias("recall"), (2 * F.col("overlap") / (F.col("ns") + F.col("nt"))).alias("f1")
    )


def best_per_community(clusters: DataFrame, communities: DataFrame) -> DataFrame:
    """(community, seed, precision, recall, f1, phi): the best set over the community's own nodes; ties by phi, then seed."""
    scores = set_scores(clusters, communities)
    measure = clusters.groupBy("seed").agg(F.first("phi", True).alias("phi")) if "phi" in clusters.columns else clusters.select("seed", F.lit(None).cast("double").alias("phi")).distinct()
    rows = scores.join(measure, "seed")
    best = F.min(F.struct((-F.col("f1")).alias("a"), F.coalesce("phi", F.lit(float("inf"))).alias("b"), "seed", "precision", "recall", "f1", "phi")).alias("x")
    found = rows.groupBy("community").agg(best).select("community", "x.seed", "x.precision", "x.recall", "x.f1", "x.phi")
    every = communities.select("community").distinct()  # a community that no set meets scores 0
    return every.join(found, "community", "left").fillna(0.0, ["precision", "recall", "f1"])


def mean_best_f1(clusters: DataFrame, communities: DataFrame) -> DataFrame:
    """One row: means over communities of f1, precision, recall and phi of the chosen sets."""
    return best_per_community(clusters, communities).agg(
        F.count("*").alias("communities"), F.avg("f1").alias("f1"), F.avg("precision").alias("precision"), F.avg("recall").alias("recall"), F.avg("phi").alias("phi")
    )


def select_communities(communities: DataFrame, count: int = 100, least: int = 10, most: int = 200, salt: str = "c") -> DataFrame:
    """(community, size): up to ``count`` communities of permitted size, in hash order."""
    size = communities.distinct().groupBy("community").agg(F.count("*").alias("size")).filter(F.col("size").between(least, most))
    return size.orderBy(F.md5(F.concat_ws("|", F.lit(salt), F.col("community").cast("string"))), "community").limit(count)


#: Coefficients of the approximation, lowest power first (fixed values).
ERFC = (-1.26551223, 1.00002368, 0.37409196, 0.09678418, -0.18628806, 0.27886807, -1.13520398, 1.48851587, -0.82215223, 0.17087277)


def erfc(x: Column) -> Column:
    """Complementary error function for any x by a fixed rational approximation (relative error below 1.2e-7)."""
    t = 1 / (1 + F.abs(x) / 2)
    poly = F.lit(ERFC[-1])
    for a in reversed(ERFC[:-1]):
        poly = F.lit(a) + t * poly
    y = t * F.exp(-x * x + poly)
    return F.when(x >= 0, y).otherwise(2 - y)


def rank_test(samples: DataFrame, value: str = "phi", group: str = "is_minimum") -> DataFrame:
    """One row (n_x, n_y, u, z, p): is ``value`` lower where ``group`` is true? One-sided, ties at half.

    Equal values share their mean rank: counts by value first, so the running sum is over
    distinct values. The p-value is normal, with tie and continuity correction.
    """
    s = samples.filter(F.col(value).isNotNull()).select(F.col(value).alias("v"), F.col(group).cast("boolean").alias("g"))
    by_value = s.groupBy("v").agg(F.sum(F.when(F.col("g"), 1).otherwise(0)).alias("x"), F.sum(F.when(F.col("g"), 0).otherwise(1)).alias("y"))
    before = prefix_sum(by_value, "v", "y", "y_upto")
    # pairs in which x lies above y count against x
    u = F.col("x") * (F.col("y_upto") - F.col("y")) + F.col("x") * F.col("y") / 2
    t = F.col("x") + F.col("y")
    sums = before.agg(
        F.coalesce(F.sum("x"), F.lit(0)).alias("n_x"), F.coalesce(F.sum("y"), F.lit(0)).alias("n_y"), F.coalesce(F.sum(u), F.lit(0.0)).alias("u"), F.coalesce(F.sum(t * t * t - t), F.lit(0)).alias("ties")
    )
    n = F.col("n_x") + F.col("n_y")
    var = F.col("n_x") * F.col("n_y") / 12.0 * ((n + 1) - F.col("ties") / (n * (n - 1)))
    z = F.when((n > 1) & (var > 0), (F.col("u") - F.col("n_x") * F.col("n_y") / 2.0 + 0.5) / F.sqrt(var))
    out = sums.select("n_x", "n_y", "u", z.alias("z"))
    return out.withColumn("p", F.when(F.col("z").isNotNull(), erfc(-F.col("z") / F.lit(2.0**0.5)) / 2))


def log10_of(p: Column) -> Column:
    """log10 of a probability; of one too small for a double minus infinity, where Spark's own gives null."""
    return F.when(p == 0, F.lit(float("-inf"))).otherwise(F.log10(p))


def prefix_sum(df: DataFrame, by: str, value: str, into: str) -> DataFrame:
    """Running sum over the whole table in two levels: ranges, then offsets of ranges; never one task for all rows."""
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    from ..scratch import materialize

    ranged = materialize(df.repartitionByRange(parts, by).withColumn("__part", F.spark_partition_id()), "ranges")
    offsets = ranged.groupBy("__part").agg(F.sum(value).alias("__sum"))  # one row a range
    w = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = offsets.select("__part", F.coalesce(F.sum("__sum").over(w), F.lit(0)).alias("__off"))
    inner = Window.partitionBy("__part").orderBy(by).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return ranged.join(F.broadcast(offsets), "__part").withColumn(into, F.sum(value).over(inner) + F.col("__off")).drop("__part", "__off")


def relative_gain(a: Column, b: Column, least: float = 0.05) -> Column:
    """True where b is at least 5 % better than a."""
    return F.try_divide(b - a, a) >= least
