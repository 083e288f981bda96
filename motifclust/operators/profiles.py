"""Network community profiles and distributions of sizes and conductances."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def community_profile(sets: DataFrame, by: tuple[str, ...] = (), log_bins: int | None = None) -> DataFrame:
    """(by..., size, phi): least conductance of each size over ``sets`` (size, phi).

    Rows may be chosen sets, every prefix of every sweep (their k as size), or
    neighbourhoods. With ``log_bins`` sizes are binned, that many bins a factor of ten.
    """
    s = sets.filter("phi IS NOT NULL AND size > 0")
    if log_bins:
        s = s.withColumn("size", F.floor(F.log10("size") * log_bins).cast("long"))
    return s.groupBy(*by, "size").agg(F.min("phi").alias("phi"))


def profile_gap(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (sizes, mean_log_ratio, max_log_ratio) of two profiles where both are defined and positive."""
    both = a.select("size", F.col("phi").alias("x")).join(b.select("size", F.col("phi").alias("y")), "size").filter("x > 0 AND y > 0")
    gap = F.log10(F.col("y") / F.col("x"))
    return both.agg(F.count("*").alias("sizes"), F.avg(gap).alias("mean_log_ratio"), F.max(F.abs(gap)).alias("max_log_ratio"))


def size_phi_distribution(sets: DataFrame, by: tuple[str, ...] = (), bins: int = 4) -> DataFrame:
    """(by..., size_class, size_bin, phi_bin, n): how many sets fall where; classes below 100, to 200, above."""
    s = sets.filter("phi IS NOT NULL AND size > 0")
    kind = F.when(F.col("size") < 100, "small").when(F.col("size") <= 200, "middle").otherwise("large")
    phi_bin = F.when(F.col("phi") > 0, F.floor(F.log10("phi") * bins)).otherwise(F.lit(-9999))
    return s.select(*by, kind.alias("size_class"), F.floor(F.log10("size") * bins).cast("long").alias("size_bin"), phi_bin.cast("long").alias("phi_bin")).groupBy(
        *by, "size_class", "size_bin", "phi_bin"
    ).agg(F.count("*").alias("n"))
