"""Parameters and bounds that the guarantees speak of."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import Graph, induced_subgraph
from .motifs import Motif
from .weights import motif_degrees, motif_weights


def ego_bound(c: float) -> tuple[float, float]:
    """Upper bounds on the best neighbourhood's conductance at coefficient ``c``: the strong and the weak."""
    s = math.sqrt(1 - c)
    return ((1 - c) / (1 - c + (c / (1 + s)) ** 2) if c > 0 else 1.0), min(2 * (1 - c), 1.0)


def ego_bound_column(c: Column) -> tuple[Column, Column]:
    s = F.sqrt(1 - c)
    return (1 - c) / (1 - c + F.pow(c / (1 + s), F.lit(2.0))), F.least(2 * (1 - c), F.lit(1.0))


def theory_params(vol_t: float, eta: float) -> dict[str, float]:
    """Tolerances for a target of motif volume ``vol_t`` and the walk probability for inverse mixing time ``eta``."""
    return {"eps_low": 1 / (10 * vol_t), "eps_high": 1 / (5 * vol_t), "walk_prob": 1 - eta}


def quality_bound(phi_t: float, eta: float) -> float:
    """Order of the conductance that a good seed of the target reaches (logarithms left out)."""
    return min(math.sqrt(phi_t), phi_t / math.sqrt(eta))


def seed_core(w: DataFrame, target: DataFrame, good: DataFrame, k: int) -> DataFrame:
    """One row (target_vol, good_vol, is_core): do the good seeds hold half of the target's motif volume?"""
    d = motif_degrees(w, k).select(F.col("u").alias("node"), "mdeg")
    vol = lambda s, name: s.select("node").distinct().join(d, "node").agg(F.coalesce(F.sum("mdeg"), F.lit(0)).alias(name))
    out = vol(target, "target_vol").crossJoin(vol(good, "good_vol"))
    return out.withColumn("is_core", 2 * F.col("good_vol") >= F.col("target_vol"))


def inverse_mixing_time(g: Graph, target: DataFrame, motif: Motif, tol: float = 1e-6, max_iter: int = 200) -> float:
    """Spectral gap of the lazy walk on the target's own motif-weighted subgraph."""
    from .spectral import second_vector

    return max(0.0, 1.0 - second_vector(motif_weights(induced_subgraph(g, target), motif), tol, max_iter)[1])
