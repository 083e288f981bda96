"""Functions callable from SQL: conductance, cosine, and the local cluster of one seed as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from ..operators.kernel import Csr, Work, choose, push_fixed, sweep

PHI_SQL = "CREATE OR REPLACE TEMPORARY FUNCTION phi_of(cut DOUBLE, vol DOUBLE, total DOUBLE) RETURNS DOUBLE RETURN CASE WHEN least(vol, total - vol) > 0 THEN cut / least(vol, total - vol) END"


@F.pandas_udf(DoubleType())
def cosine(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of two array columns; null or zero vectors give null."""

    def one(x: np.ndarray | None, y: np.ndarray | None) -> float | None:
        if x is None or y is None:
            return None
        n = float(np.linalg.norm(x) * np.linalg.norm(y))
        return float(np.dot(x, y)) / n if n else None

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")


@F.pandas_udf(DoubleType())
def phi_agg(cut: pd.Series, vol: pd.Series, total: pd.Series) -> float:
    """Grouped conductance: sums of cut and volume against the total."""
    c, v, t = float(cut.sum()), float(vol.sum()), float(total.max()) if len(total) else 0.0
    side = min(v, t - v)
    return c / side if side > 0 else float("nan")


class LocalClusterOf:
    """Table function: LATERAL local_cluster_of(seed, edges, walk_prob, eps) over an array of (u, v, weight)."""

    def eval(self, seed: int, edges: list, walk_prob: float, eps: float) -> Iterator[tuple[int, int, float]]:
        u, v, weight = (np.array([e[k] for e in edges], np.int64) for k in range(3))
        g = Csr.build(u, v, weight)
        at = np.flatnonzero(g.nodes == seed)
        if not len(at):
            return
        p, r = np.zeros(len(g.nodes), np.int64), np.zeros(len(g.nodes), np.int64)
        r[at] = 10**12
        push_fixed(g, p, r, eps, walk_prob, Work())
        order, _, _, phi = sweep(g, p)
        k = choose(phi, "first_local_min")
        for rank, node in enumerate(order[:k]):
            yield int(g.nodes[node]), rank + 1, float(phi[k - 1])


def register(spark: SparkSession) -> None:
    spark.sql(PHI_SQL)
    spark.udf.register("cosine", cosine)
    spark.udtf.register("local_cluster_of", F.udtf(LocalClusterOf, returnType="node bigint, rank int, phi double"))
