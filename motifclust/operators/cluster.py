"""Local clusters around seeds: weights, push, sweep, the best of a ladder of tolerances."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import materialize
from .ego import ego_local_minima
from .graph import Graph
from .kernel import UNIT, Csr, Work, choose, push_fixed, push_float, settled, sweep
from .motifs import Mixture, Motif
from .push import BROADCAST_ROWS, approx_ppr, csr_of, eps_ladder, push_stats, rows_from, seed_rows, spread, start_state
from .sweep import best_prefix, prefix_members, sweep_order, sweep_profile, sweep_profile_motif
from .triangles import triangle_weights_by_kind
from .weights import motif_degrees, motif_instances, motif_weights, size_of

RESULT = "seed long, node long, rank int, size long, cut long, vol long, phi double, eps double, no_motif boolean, pushes long, pushed_degree long, support long"
#: Rows that a task gathers before it hands them on.
BATCH_ROWS = 50_000


@dataclass
class Weighted:
    """A graph weighted once for a motif, for any number of seeds."""

    graph: Graph
    motif: Motif | Mixture
    weights: DataFrame
    mean_motif_degree: float
    mean_weighted_degree: float

    @staticmethod
    def of(g: Graph, motif: Motif | Mixture, weights: DataFrame | None = None) -> Weighted:
        w = motif_weights(g, motif) if weights is None else weights
        w = w if getattr(w, "_stored", False) else materialize(w, "weights")
        total = w.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0]
        n = max(1, g.nodes.count())
        return Weighted(g, motif, w, total / (size_of(motif) - 1) / n, total / n)

    @staticmethod
    def of_each(g: Graph, motifs: dict[str, Motif]) -> Iterator[tuple[str, Weighted]]:
        """The graph weighted for each motif; kinds of directed triangles are found in one pass."""
        kinds = tuple(m.triangle_kind for m in motifs.values() if m.triangle_kind and not m.induced)
        found: dict = {}
        for name, motif in motifs.items():
            if motif.triangle_kind in kinds and not motif.induced:
                found = found or triangle_weights_by_kind(g, kinds)
                yield name, Weighted.of(g, motif, found[motif.triangle_kind])
            else:
                yield name, Weighted.of(g, motif)

    def ladder(self, eps: str | float | list[float], scale: str = "motif_degree") -> list[float]:
        if isinstance(eps, str):  # "ladder", or "ladder:2,3" for these powers of ten only
            powers = tuple(map(int, eps.partition(":")[2].split(","))) if ":" in eps else (2, 3, 4)
            return eps_ladder(self.mean_motif_degree if scale == "motif_degree" else self.mean_weighted_degree, powers)
        return [float(x) for x in (eps if isinstance(eps, (list, tuple)) else [eps])]


def choose_objective(motif: Motif | Mixture) -> str:
    """Weights give the motif's own conductance for up to three nodes; beyond, instances do."""
    return "weighted" if size_of(motif) <= 3 else "motif"


def _in_kernel(g: Csr, rows: DataFrame, walk_prob: float, tolerances: list[float], cut_rule: str, arithmetic: str, min_size: int, max_size: int | None) -> DataFrame:
    sent = rows.sparkSession.sparkContext.broadcast(g)
    push = push_fixed if arithmetic == "fixed" else push_float

    def cluster(seed: int, nodes: np.ndarray, mass: np.ndarray) -> tuple:
        g, work, best = sent.value, Work(), None
        p, r = start_state(g, nodes, mass, arithmetic)
        if not r.any():
            return seed, np.sort(nodes), 0, 0, np.nan, np.nan, True, 0, 0, 0
        for eps in tolerances:  # coarse to fine; the finer goes on from where the coarser ended
            push(g, p, r, eps, walk_prob, work)
            order, cut, vol, phi = sweep(g, p, work.nodes(), settled(cut_rule, min_size, max_size))
            k = choose(phi, cut_rule, min_size, max_size)
            if k and (best is None or phi[k - 1] < best[0]):
                best = (phi[k - 1], order[:k].copy(), int(cut[k - 1]), int(vol[k - 1]), eps)
        support = int((p[work.nodes()] > 0).sum())
        phi, order, cut, vol, eps = best or (np.nan, None, 0, 0, np.nan)
        return seed, np.sort(nodes) if best is None else g.nodes[order], cut, vol, phi, eps, False, work.pushes, work.pushed_degree, support

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for seed in _by_seed(batches):
            held.append(cluster(*seed))
            n += len(held[-1][1])
            if n >= BATCH_ROWS:
                yield _result(held)
                held, n = [], 0
        if held:
            yield _result(held)

    # a seed has few rows and its work is short: frames made for each of them would cost as much
    return spread(rows).sortWithinPartitions("seed").mapInArrow(run, RESULT)


def _by_seed(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(seed, nodes, masses) from rows in order of their seeds; a seed may go on in the next batch."""
    seed, held = None, []
    for batch in batches:
        seeds, nodes, mass = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("seed", "node", "mass"))
        ends = [*(np.flatnonzero(seeds[1:] != seeds[:-1]) + 1).tolist(), len(seeds)]
        for a, b in zip([0, *ends[:-1]], ends, strict=True):
            if a < b:
                if held and seeds[a] != seed:
                    yield seed, *(np.concatenate(x) for x in zip(*held, strict=True))
                    held = []
                seed = int(seeds[a])
                held.append((nodes[a:b], mass[a:b]))
    if held:
        yield seed, *(np.concatenate(x) for x in zip(*held, strict=True))


def _result(found: list[tuple]) -> pa.RecordBatch:
    """Rows of ``RESULT`` from (seed, members, cut, vol, phi, eps, no_motif, pushes, pushed_degree, support); no number: null."""
    size = np.array([len(x[1]) for x in found])
    values = dict(zip([c for c in _names() if c not in ("rank", "size")], zip(*found, strict=True), strict=True))
    ends = np.cumsum(size)
    columns = {"node": np.concatenate(values.pop("node")), "rank": np.arange(1, ends[-1] + 1) - np.repeat(ends - size, size), "size": np.repeat(size, size)}
    columns |= {c: np.repeat(np.array(x), size) for c, x in values.items()}
    types = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "boolean": pa.bool_()}
    named = [c.split() for c in RESULT.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(columns[c], types[t], from_pandas=t == "double") for c, t in named], [c for c, _ in named])


def _names() -> list[str]:
    return [c.split()[0] for c in RESULT.split(", ")]


def local_cluster(
    g: Graph | Weighted,
    motif: Motif | Mixture | None,
    seeds: DataFrame,
    *,
    walk_prob: float = 0.98,
    eps: str | float | list[float] = "ladder",
    cut_rule: str = "first_local_min",
    objective: str | None = None,
    arithmetic: str = "fixed",
    schedule: str = "auto",
    eps_scale: str = "motif_degree",
    min_size: int = 1,
    max_size: int | None = None,
    most_rows: int = BROADCAST_ROWS,
) -> DataFrame:
    """One row per member of each seed's cluster: seed, node, rank and the cluster's measures and work.

    A seed in no instance returns itself with phi null and ``no_motif``. Directed motifs
    use the arcs; the edge motif the undirected graph. Of the ladder's sets the one of
    least conductance stays, of equals the coarser.
    """
    weighted = g if isinstance(g, Weighted) else Weighted.of(g, motif)
    tolerances = sorted(weighted.ladder(eps, eps_scale), reverse=True)
    objective = objective or choose_objective(weighted.motif)
    rows = seed_rows(seeds)
    if objective == "weighted" and schedule in ("auto", "kernel"):
        csr = csr_of(weighted.weights, most_rows)
        if csr is None and schedule == "kernel":
            raise ValueError(f"the graph has more than {most_rows} rows")
        if csr is not None:
            return _in_kernel(csr, rows, walk_prob, tolerances, cut_rule, arithmetic, min_size, max_size)
    return _by_plans(weighted, rows, walk_prob, tolerances, cut_rule, objective, arithmetic, schedule, min_size, max_size, most_rows)


def _by_plans(weighted: Weighted, rows: DataFrame, walk_prob: float, tolerances: list[float], cut_rule: str, objective: str, arithmetic: str, schedule: str, min_size: int, max_size: int | None, most_rows: int) -> DataFrame:
    w, k = weighted.weights, size_of(weighted.motif)
    deg = materialize(motif_degrees(w, k), "degrees")
    total = materialize(w.agg(F.sum("weight").alias("total")), "total")
    instances = materialize(motif_instances(weighted.graph, weighted.motif), "instances") if objective == "motif" else None
    unit = float(UNIT) if arithmetic == "fixed" else 1.0
    found = ppr = None
    for step, eps in enumerate(tolerances):  # coarse to fine; the finer goes on from where the coarser ended
        ppr = materialize(approx_ppr(w, rows, walk_prob=walk_prob, eps=eps, schedule=schedule, arithmetic=arithmetic, most_rows=most_rows, start=ppr), "ppr")
        order = materialize(sweep_order(ppr, deg, unit), "order")
        profile = sweep_profile(order, rows_from(w, order.select(F.col("node").alias("u"))), total) if objective == "weighted" else sweep_profile_motif(order, instances)
        best = best_prefix(profile, cut_rule, min_size, max_size)
        here = prefix_members(order, best).join(best, "seed").withColumn("eps", F.lit(eps)).withColumn("step", F.lit(step))
        found = here if found is None else found.unionByName(here)
    found = materialize(found, "found")
    pick = found.groupBy("seed").agg(F.min(F.struct("phi", "step")).alias("b")).select("seed", F.col("b.step").alias("step"))
    work = push_stats(ppr).select("seed", "pushes", "pushed_degree", "support")
    kept = found.join(pick, ["seed", "step"]).join(work, "seed").withColumn("no_motif", F.lit(False))
    alone = rows.join(kept.select("seed").distinct(), "seed", "left_anti").select("seed", "node")
    alone = alone.join(deg.select(F.col("u").alias("node"), F.lit(False).alias("out")), "node", "left").select("seed", "node", F.coalesce("out", F.lit(True)).alias("no_motif"))
    names, types = _names(), dict(c.split() for c in RESULT.split(", "))
    filled = {"rank": F.lit(1), "size": F.lit(1), "cut": F.lit(0), "vol": F.lit(0), "phi": F.lit(None), "eps": F.lit(None), "pushes": F.lit(0), "pushed_degree": F.lit(0), "support": F.lit(0)}
    both = kept.select(*(F.col(c).cast(types[c]) for c in names)), alone.select(*((F.col(c) if c in ("seed", "node", "no_motif") else filled[c]).cast(types[c]).alias(c) for c in names))
    return both[0].unionByName(both[1])


def local_clusters_all(g: Graph | Weighted, motif: Motif | Mixture | None, seeds: str | DataFrame = "all", **options) -> DataFrame:
    """Clusters from every node, from the local minima of the ego scan (clique motifs), or from given seeds."""
    graph, motif = (g.graph, g.motif) if isinstance(g, Weighted) else (g, motif)
    if isinstance(seeds, DataFrame):
        rows = seeds
    elif seeds == "all":
        rows = graph.nodes
    elif seeds in ("ego_minima", "non_minima"):
        minima = ego_local_minima(graph, size_of(motif)).select("node")
        rows = minima if seeds == "ego_minima" else graph.nodes.join(minima, "node", "left_anti")
    else:
        raise ValueError(seeds)
    return local_cluster(g, motif, rows, **options)
