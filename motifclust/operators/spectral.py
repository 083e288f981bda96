"""The global baseline: a sweep over the second eigenvector of the normalised Laplacian."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import materialize
from .accuracy import prefix_sum
from .components import connected_components
from .kernel import Csr
from .measures import phi
from .push import BROADCAST_ROWS, csr_of


def _largest(w: DataFrame) -> DataFrame:
    parts = connected_components(w, "u", "v")
    best = parts.groupBy("component").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "component").limit(1)
    keep = materialize(parts.join(best, "component", "left_semi").select(F.col("node").alias("u")), "component")
    return w.join(keep, "u", "left_semi")


def _hashed_start(u: Column) -> Column:
    return F.pmod(F.xxhash64(u), F.lit(20011)) / 10005.5 - 1


def _leading(apply: Callable[[np.ndarray], np.ndarray], x: np.ndarray, trivial: np.ndarray, tol: float, steps: int = 160, restarts: int = 200) -> tuple[np.ndarray, float]:
    """Largest eigenpair orthogonal to ``trivial`` by restarted Lanczos; stops by the residual, never by a number of steps."""
    for _ in range(restarts):
        basis, alpha, beta = [], [], []
        v = x - trivial * (trivial @ x)
        v /= np.linalg.norm(v)
        for _ in range(min(steps, len(x) - 1)):
            basis.append(v)
            y = apply(v)
            alpha.append(v @ y)
            held = np.array([trivial, *basis])
            for _ in range(2):  # full orthogonalisation, twice for rounding
                y = y - held.T @ (held @ y)
            beta.append(np.linalg.norm(y))
            if beta[-1] < 1e-13:
                break
            v = y / beta[-1]
        n = len(alpha)
        value, vector = np.linalg.eigh(np.diag(alpha) + np.diag(beta[: n - 1], 1) + np.diag(beta[: n - 1], -1))
        x = np.array(basis).T @ vector[:, -1]
        if np.linalg.norm(apply(x) - value[-1] * x) < tol:
            return x, float(value[-1])
    raise RuntimeError("the second vector did not settle")


def _largest_part(g: Csr) -> np.ndarray:
    """Positions of the largest component's nodes, of equals the one with the least node."""
    label, owner = np.arange(len(g.nodes)), np.repeat(np.arange(len(g.nodes)), np.diff(g.start))
    while True:
        least = label.copy()
        np.minimum.at(least, owner, label[g.near])
        least = np.minimum(least, least[least])
        if (least == label).all():
            break
        label = least
    names, size = np.unique(label, return_counts=True)
    return np.flatnonzero(label == names[np.argmax(size)])


def _second_of_arrays(g: Csr, start: np.ndarray, tol: float) -> tuple[np.ndarray, float]:
    """(vector, second eigenvalue of the lazy walk) of a connected graph held as arrays."""
    n, root = len(g.nodes), np.sqrt(g.wdeg)
    owner = np.repeat(np.arange(n), np.diff(g.start))
    t = g.weight / (root[owner] * root[g.near])
    trivial = root / np.linalg.norm(root)
    if n < 2:
        return np.zeros(n), 0.0
    x, value = _leading(lambda v: np.bincount(owner, weights=t * v[g.near], minlength=n), start, trivial, tol)
    return x, 0.5 + 0.5 * value


def _component_arrays(w: DataFrame, most_rows: int) -> tuple[Csr, np.ndarray] | None:
    """The largest component and the hashed start, or None if there are more than ``most_rows`` rows."""
    g = csr_of(w, most_rows)
    if g is None:
        return None
    part = _largest_part(g)
    entry, owner = g.rows(part)
    g = Csr.build(g.nodes[part][owner], g.nodes[g.near[entry]], g.weight[entry])
    start = w.select("u").distinct().select("u", _hashed_start(F.col("u")).alias("x")).toArrow().sort_by("u")  # at most ``most_rows`` rows
    return g, start.column("x").to_numpy()[np.searchsorted(start.column("u").to_numpy(), g.nodes)]


def _sweep_arrays(g: Csr, x: np.ndarray) -> tuple[tuple, np.ndarray]:
    """((size, k, cut, vol, phi) of the best prefix, positions in order)."""
    order = np.lexsort((g.nodes, np.round(x / np.sqrt(g.wdeg), 12)))
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    entry, owner = g.rows(order)
    cut = np.cumsum(np.bincount(owner, weights=np.where(rank[g.near[entry]] > owner, g.weight[entry], -g.weight[entry]), minlength=len(order))).astype(np.int64)
    vol = np.cumsum(g.wdeg[order])
    side = np.minimum(vol, g.total - vol)
    k = np.arange(1, len(order) + 1)
    size = np.minimum(k, len(order) - k)
    ok = np.flatnonzero(side > 0)
    if not len(ok):
        return (None,) * 5, order
    ratio = cut[ok] / side[ok]
    best = ok[np.lexsort((k[ok], size[ok], ratio))[0]]
    return (int(size[best]), int(k[best]), int(cut[best]), int(vol[best]), float(cut[best] / side[best])), order


def second_vector(w: DataFrame, tol: float = 1e-9, max_iter: int = 20_000, every: int = 5, most_rows: int = BROADCAST_ROWS) -> tuple[DataFrame, float]:
    """((u, x, wdeg), second eigenvalue of the lazy normalised walk) on the largest component.

    A graph of up to ``most_rows`` rows is solved as arrays; beyond, by power iteration
    with the trivial vector projected out, a join and a sum a step. Either way the start
    comes from a hash of the id and the end from the residual; a vector that does not
    settle raises.
    """
    held = _component_arrays(w, most_rows)
    if held is not None:
        g, start = held
        x, value = _second_of_arrays(g, start, tol)
        return w.sparkSession.createDataFrame(list(zip(g.nodes.tolist(), x.tolist(), g.wdeg.tolist(), strict=True)), "u long, x double, wdeg long"), value
    w = materialize(_largest(w), "component_weights")
    deg = materialize(w.groupBy("u").agg(F.sum("weight").alias("wdeg")), "degrees")
    total = deg.agg(F.sum("wdeg")).first()[0]
    if not total:
        return deg.withColumn("x", F.lit(0.0)).select("u", "x", "wdeg"), 0.0
    norm = w.join(deg, "u").join(deg.select(F.col("u").alias("v"), F.col("wdeg").alias("vdeg")), "v")
    norm = materialize(norm.select("u", "v", (F.col("weight") / F.sqrt(F.col("wdeg") * F.col("vdeg"))).alias("t")), "normalised")
    x = deg.select("u", "wdeg", _hashed_start(F.col("u")).alias("x"))
    for k in range(1, max_iter + 1):
        moved = x.join(norm, "u").groupBy(F.col("v").alias("u")).agg(F.sum(F.col("x") * F.col("t")).alias("y"))
        both = materialize(x.join(moved, "u", "left").select("u", "wdeg", "x", ((F.col("x") + F.coalesce("y", F.lit(0.0))) / 2).alias("y")), "vector")
        xx, xy, yy, xt, yt = both.selectExpr("sum(x * x)", "sum(x * y)", "sum(y * y)", "sum(x * sqrt(wdeg))", "sum(y * sqrt(wdeg))").first()
        # inner products once the trivial part is taken out of both
        xx, xy, yy = xx - xt * xt / total, xy - xt * yt / total, yy - yt * yt / total
        if xx <= 0 or yy <= 0:
            return x.select("u", F.lit(0.0).alias("x"), "wdeg"), 0.0
        value = xy / xx
        along, size = yt / total, math.sqrt(yy)
        x = both.select("u", "wdeg", ((F.col("y") - along * F.sqrt("wdeg")) / size).alias("x"))
        if k % every == 0 and max(0.0, yy / xx - value * value) < tol * tol:
            return x.select("u", "x", "wdeg"), value
    raise RuntimeError(f"the second vector did not settle in {max_iter} steps")


def spectral_sweep(w: DataFrame, tol: float = 1e-9, most_rows: int = BROADCAST_ROWS) -> tuple[DataFrame, DataFrame]:
    """((size, cut, vol, phi) of the best prefix, (node, k) ranks): prefixes of the vector over root degree, by range sums."""
    held = _component_arrays(w, most_rows)
    if held is not None:
        g, start = held
        best, order = _sweep_arrays(g, _second_of_arrays(g, start, tol)[0])
        spark = w.sparkSession
        ranks = list(zip(g.nodes[order].tolist(), range(1, len(order) + 1), strict=True))
        return spark.createDataFrame([best], "size long, k long, cut long, vol long, phi double"), spark.createDataFrame(ranks, "node long, k long")
    x, _ = second_vector(w, tol, most_rows=most_rows)
    x = materialize(x.select("u", "wdeg", F.round(F.col("x") / F.sqrt("wdeg"), 12).alias("x")), "coordinates")
    one = x.withColumn("one", F.lit(1)).withColumn("key", F.struct("x", "u"))
    ranks = materialize(prefix_sum(one, "key", "one", "k").select("u", "wdeg", "k"), "ranks")
    ends = w.join(ranks.select("u", "k"), "u").join(ranks.select(F.col("u").alias("v"), F.col("k").alias("kv")), "v")
    gained = ends.groupBy("k").agg(F.sum(F.when(F.col("kv") > F.col("k"), F.col("weight")).otherwise(-F.col("weight"))).alias("d"))
    steps = prefix_sum(prefix_sum(ranks.join(gained, "k"), "k", "d", "cut"), "k", "wdeg", "vol")
    total = ranks.agg(F.sum("wdeg").alias("total"))
    n = ranks.agg(F.max("k").alias("n"))
    prof = steps.crossJoin(F.broadcast(total)).crossJoin(F.broadcast(n)).withColumn("phi", phi(F.col("cut"), F.col("vol"), F.col("total")))
    best = prof.filter("phi IS NOT NULL").agg(F.min(F.struct("phi", F.least("k", F.col("n") - F.col("k")).alias("size"), "k", "cut", "vol")).alias("b"))
    return best.select("b.size", "b.k", "b.cut", "b.vol", "b.phi"), ranks.select(F.col("u").alias("node"), "k")
