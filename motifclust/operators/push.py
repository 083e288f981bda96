"""Approximate personalized PageRank from many seeds at once.

Three schedules give the same fixed-point integers: ``kernel`` (the weighted graph
travels to the tasks, if it is small enough), ``fetch_push`` (a task pushes with the
rows it has and asks for the others; as many joins as the cluster is deep) and
``bsp`` (one join a round, for tests and for supports that no task can hold).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import discard, materialize
from .kernel import RATIO, UNIT, Csr, Work, eps_units, push_fixed, push_float

#: Rows of the weighted graph (8 bytes each as arrays) that may travel to every task.
BROADCAST_ROWS = 12_000_000
#: Node ids (8 bytes each) that may travel to every task to pick their rows.
BROADCAST_NODES = 1_000_000
STATS = "pushes long, pushed_degree long, rounds long, support long"


def seed_rows(seeds: DataFrame) -> DataFrame:
    """(seed, node, mass) from (seed), (node) or rows of that form; masses of a seed are made to sum to 1."""
    cols = seeds.columns
    if {"seed", "node", "mass"} <= set(cols):
        total = seeds.groupBy("seed").agg(F.sum("mass").alias("t"))
        return seeds.join(total, "seed").select(F.col("seed").cast("long"), F.col("node").cast("long"), (F.col("mass") / F.col("t")).alias("mass"))
    if {"seed", "node"} <= set(cols):
        return seed_rows(seeds.select("seed", "node", F.lit(1.0).alias("mass")))
    c = F.col(cols[0]).cast("long")
    return seeds.select(c.alias("seed"), c.alias("node"), F.lit(1.0).alias("mass")).filter("seed IS NOT NULL").distinct()


def csr_of(w: DataFrame, most_rows: int = BROADCAST_ROWS) -> Csr | None:
    """The weighted graph as arrays, or None if it has more than ``most_rows`` rows."""
    if w.count() > most_rows:
        return None
    reach = w.agg(F.max(F.greatest(F.abs("u"), F.abs("v"), F.abs("weight"))).alias("m")).first()["m"] or 0
    kind = "int" if reach < 1 << 31 else "long"  # the driver holds all rows for a moment
    t = w.select(*(F.col(c).cast(kind) for c in ("u", "v", "weight"))).toArrow()
    columns = [t.column(c).to_numpy() for c in ("u", "v", "weight")]
    del t
    return Csr.build(*columns)


def start_state(g: Csr, nodes: np.ndarray, mass: np.ndarray, arithmetic: str) -> tuple[np.ndarray, np.ndarray]:
    at = np.searchsorted(g.nodes, nodes)
    ok = (at < len(g.nodes)) & (g.nodes[np.minimum(at, len(g.nodes) - 1)] == nodes) if len(g.nodes) else np.zeros(len(nodes), bool)
    fixed = arithmetic == "fixed"
    p, r = np.zeros(len(g.nodes), np.int64 if fixed else float), np.zeros(len(g.nodes), np.int64 if fixed else float)
    mass = mass[ok]
    np.add.at(r, at[ok], np.floor(mass * UNIT + 0.5).astype(np.int64) if fixed else mass)
    return p, r


def approx_ppr(
    w: DataFrame, seeds: DataFrame, *, walk_prob: float = 0.98, eps: float = 1e-4, schedule: str = "auto", arithmetic: str = "fixed", most_rows: int = BROADCAST_ROWS, max_rounds: int = 2000,
    start: DataFrame | None = None,
) -> DataFrame:
    """(seed, node, p, r, pushes, pushed_degree, rounds): the approximate vector and what is left.

    ``w`` holds (u, v, weight) in both directions. In fixed point p and r count units of
    10^-12. A seed that is in no instance has no row.
    """
    if not 0 < walk_prob < 1:
        raise ValueError("the walk probability lies between 0 and 1")
    rows = seed_rows(seeds)
    if schedule in ("auto", "kernel"):
        g = csr_of(w, most_rows)
        if g is not None:
            return _by_kernel(g, rows, walk_prob, eps, arithmetic, start)
        if schedule == "kernel":
            raise ValueError(f"the graph has more than {most_rows} rows")
    if schedule == "bsp":
        return _by_rounds(w, rows, walk_prob, eps, arithmetic, max_rounds, start)
    return _by_fetching(w, rows, walk_prob, eps, arithmetic, max_rounds, start)


def spread(rows: DataFrame) -> DataFrame:
    """Seeds dealt over all cores: few small rows stand for long work, so they must not be coalesced into one task."""
    spark = rows.sparkSession
    return rows.repartition(max(2 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), "seed")


def _result_type(arithmetic: str) -> str:
    kind = "long" if arithmetic == "fixed" else "double"
    return f"seed long, node long, p {kind}, r {kind}, pushes long, pushed_degree long, rounds long"


def _frame(seed: int, nodes: np.ndarray, p: np.ndarray, r: np.ndarray, work: Work) -> pd.DataFrame:
    on = work.nodes()
    on = on[(p[on] > 0) | (r[on] > 0)]
    return pd.DataFrame({"seed": seed, "node": nodes[on], "p": p[on], "r": r[on], "pushes": work.pushes, "pushed_degree": work.pushed_degree, "rounds": work.rounds})


def _by_kernel(g: Csr, rows: DataFrame, walk_prob: float, eps: float, arithmetic: str, start: DataFrame | None = None) -> DataFrame:
    sent = rows.sparkSession.sparkContext.broadcast(g)
    push = push_fixed if arithmetic == "fixed" else push_float
    if start is not None:

        def go_on(key: tuple, state: pd.DataFrame) -> pd.DataFrame:
            g, first = sent.value, state.iloc[0]
            work = Work(int(first["pushes"]), int(first["pushed_degree"]), int(first["rounds"]))
            p, r = (np.zeros(len(g.nodes), np.int64 if arithmetic == "fixed" else float) for _ in range(2))
            at = np.searchsorted(g.nodes, state["node"].to_numpy())
            p[at], r[at] = state["p"].to_numpy(), state["r"].to_numpy()
            work.touched.append(np.sort(at))
            push(g, p, r, eps, walk_prob, work)
            return _frame(key[0], g.nodes, p, r, work)

        return start.groupBy("seed").applyInPandas(go_on, _result_type(arithmetic))

    def run(key: tuple, seed: pd.DataFrame) -> pd.DataFrame:
        g, work = sent.value, Work()
        p, r = start_state(g, seed["node"].to_numpy(), seed["mass"].to_numpy(), arithmetic)
        push(g, p, r, eps, walk_prob, work)
        return _frame(key[0], g.nodes, p, r, work)

    return spread(rows).groupBy("seed").applyInPandas(run, _result_type(arithmetic))


def rows_from(w: DataFrame, nodes: DataFrame) -> DataFrame:
    """(u, v, weight) of the nodes in column ``u``; where they are few, the other rows are left out before they travel."""
    few = materialize(nodes.select("u").distinct(), "few")
    rows = w.select("u", "v", "weight")
    return rows.join(F.broadcast(few), "u", "left_semi") if few.count() <= BROADCAST_NODES else rows


def _by_fetching(w: DataFrame, rows: DataFrame, walk_prob: float, eps: float, arithmetic: str, max_rounds: int, begun: DataFrame | None = None) -> DataFrame:
    """Push with the rows at hand, fetch those of nodes that are active or nearly so, go on; the order of pushes is that of the kernel."""
    deg = materialize(w.groupBy("u").agg(F.sum("weight").alias("wdeg")), "degrees")
    kind = "long" if arithmetic == "fixed" else "double"
    state_type = f"seed long, node long, p {kind}, r {kind}, pushes long, pushed_degree long, rounds long, done boolean, wdeg long"
    start = F.floor(F.col("mass") * UNIT + 0.5).cast("long") if arithmetic == "fixed" else F.col("mass")
    zero = F.lit(0).cast("long")
    of_node = deg.withColumnRenamed("u", "node")
    state = rows.join(of_node, "node").select(
        "seed", "node", F.lit(0).cast(kind).alias("p"), start.alias("r"), zero.alias("pushes"), zero.alias("pushed_degree"), zero.alias("rounds"), F.lit(False).alias("done"), "wdeg"
    )
    if begun is not None:
        state = begun.withColumn("done", F.lit(False)).join(of_node, "node").select(*state.columns)
    last = state = materialize(state, "state")
    near = (eps_units(eps) if arithmetic == "fixed" else eps) / 2
    push = push_fixed if arithmetic == "fixed" else push_float

    def run(key: tuple, state: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        if state.empty:
            return pd.DataFrame({c.split()[0]: [] for c in state_type.split(", ")})
        # the state and rows of u carry degrees, so that a node whose row is not here can tell whether it is active
        u, v, weight = (rows[c].to_numpy() for c in ("u", "v", "weight"))
        nodes = np.unique(np.concatenate([u, v, state["node"].to_numpy()]))
        row = np.searchsorted(nodes, u)
        order = np.lexsort((v, row))
        wdeg = np.zeros(len(nodes), np.int64)
        wdeg[np.searchsorted(nodes, v)] = rows["vdeg"].to_numpy()
        wdeg[np.searchsorted(nodes, state["node"].to_numpy())] = state["wdeg"].to_numpy()
        known = np.zeros(len(nodes), bool)
        known[row] = True
        wdeg[known] = np.bincount(row, weights=weight, minlength=len(nodes)).astype(np.int64)[known]
        g = Csr(nodes, np.searchsorted(row[order], np.arange(len(nodes) + 1)), np.searchsorted(nodes, v[order]), weight[order].astype(np.int64), wdeg, 0)
        at = np.searchsorted(nodes, state["node"].to_numpy())
        p, r = (np.zeros(len(nodes), np.int64 if arithmetic == "fixed" else float) for _ in range(2))
        p[at], r[at] = state["p"].to_numpy(), state["r"].to_numpy()
        first = state.iloc[0]
        work = Work(int(first["pushes"]), int(first["pushed_degree"]), int(first["rounds"]))
        work.touched.append(np.sort(at))
        done = push(g, p, r, eps, walk_prob, work, known)
        out = _frame(key[0], nodes, p, r, work)
        return out.assign(done=done, wdeg=wdeg[np.searchsorted(nodes, out["node"].to_numpy())])

    ended = None
    for _ in range(max_rounds):
        # a node that was pushed keeps half of what makes it active; any other row is asked for when it is needed
        wanted = state.filter(F.col("r") >= F.lit(near) * F.col("wdeg")).select("seed", F.col("node").alias("u"))
        rows_of = wanted.join(rows_from(w, wanted), "u").join(deg.select(F.col("u").alias("v"), F.col("wdeg").alias("vdeg")), "v").select("seed", "u", "v", "weight", "vdeg")
        now = materialize(state.groupBy("seed").cogroup(rows_of.withColumnRenamed("seed", "owner").groupBy("owner")).applyInPandas(run, state_type), "state")
        over = materialize(now.filter("done").drop("done", "wdeg"), "ended")
        ended = over if ended is None else ended.unionByName(over)
        discard(last)
        last, state = now, now.filter("NOT done")
        if state.isEmpty():
            discard(last, deg)
            return ended
    raise RuntimeError(f"the push asked for rows more than {max_rounds} times")


def _by_rounds(w: DataFrame, rows: DataFrame, walk_prob: float, eps: float, arithmetic: str, max_rounds: int, start: DataFrame | None = None) -> DataFrame:
    fixed = arithmetic == "fixed"
    deg = materialize(w.groupBy("u").agg(F.sum("weight").alias("wdeg")), "degrees")
    edges = w.join(deg, "u").select("u", "v", "weight", "wdeg")
    kind = "long" if fixed else "double"
    mass = F.floor(F.col("mass") * UNIT + 0.5).cast("long") if fixed else F.col("mass")
    begun = rows.select("seed", "node", F.lit(0).cast(kind).alias("p"), mass.alias("r")) if start is None else start
    state = materialize(begun.join(deg, F.col("node") == F.col("u")).select("seed", "node", "p", "r", "wdeg"), "state")
    walk = int(round(walk_prob * RATIO))
    keep = eps_units(eps) if fixed else eps
    counted = F.first("pushes").alias("pushes"), F.first("pushed_degree").alias("pushed_degree"), F.first("rounds").alias("rounds")
    work: list[DataFrame] = [] if start is None else [start.groupBy("seed").agg(*counted)]
    for k in range(max_rounds):
        active = state.filter(F.col("r") >= F.lit(keep) * F.col("wdeg"))
        if active.isEmpty():
            break
        if fixed:
            half = F.expr(f"({keep} * wdeg) div 2")
            bank = F.expr(f"cast((excess * cast({RATIO - walk} as decimal(20,0))) div {RATIO} as bigint)")
            share = F.expr("(rest * weight) div wdeg")
        else:
            half, bank, share = F.lit(keep) * F.col("wdeg") / 2, (1 - walk_prob) * F.col("excess"), F.col("rest") * F.col("weight") / F.col("wdeg")
        moved = active.select("seed", "node", half.alias("half"), (F.col("r") - half).alias("excess"), "r")
        moved = moved.select("seed", "node", "half", "r", bank.alias("bank"), (F.col("excess") - bank).alias("rest"))
        sent = moved.join(edges, moved["node"] == edges["u"]).select("seed", "node", "v", share.alias("share"))
        zero = F.lit(0).cast(kind)
        gains = sent.groupBy("seed", F.col("v").alias("node")).agg(F.sum("share").alias("r")).select("seed", "node", zero.alias("p"), "r")
        if fixed:  # what floors left over stays with the pusher
            losses = sent.groupBy("seed", "node").agg(F.sum("share").alias("sent"))
            change = moved.join(losses, ["seed", "node"]).select("seed", "node", F.col("bank").alias("p"), (F.col("half") - F.col("r") + F.col("rest") - F.col("sent")).alias("r"))
        else:
            change = moved.select("seed", "node", F.col("bank").alias("p"), (F.col("half") - F.col("r")).alias("r"))
        work.append(active.groupBy("seed").agg(F.count("*").alias("pushes"), F.sum("wdeg").alias("pushed_degree"), F.lit(1).cast("long").alias("rounds")))
        new = state.select("seed", "node", "p", "r").unionByName(gains).unionByName(change).groupBy("seed", "node").agg(F.sum("p").alias("p"), F.sum("r").alias("r"))
        state = materialize(new.join(deg, F.col("node") == F.col("u")).select("seed", "node", "p", "r", "wdeg"), "state")
        work = [materialize(_summed(work), "work")] if k % 8 == 7 else work
    else:
        raise RuntimeError(f"the push did not end in {max_rounds} rounds")
    out = state.select("seed", "node", "p", "r")
    if not work:
        z = F.lit(0).cast("long")
        return out.select("*", z.alias("pushes"), z.alias("pushed_degree"), z.alias("rounds"))
    return out.join(_summed(work), "seed", "left").fillna(0, ["pushes", "pushed_degree", "rounds"])


def _summed(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("seed").agg(*(F.sum(c).alias(c) for c in ("pushes", "pushed_degree", "rounds")))


def push_stats(ppr: DataFrame) -> DataFrame:
    """(seed, pushes, pushed_degree, rounds, support)."""
    return ppr.groupBy("seed").agg(F.max("pushes").alias("pushes"), F.max("pushed_degree").alias("pushed_degree"), F.max("rounds").alias("rounds"), F.sum((F.col("p") > 0).cast("long")).alias("support"))


def _exact_in_kernel(g: Csr, rows: DataFrame, walk_prob: float, tol: float) -> DataFrame:
    sent = rows.sparkSession.sparkContext.broadcast(g)

    def run(key: tuple, seed: pd.DataFrame) -> pd.DataFrame:
        g = sent.value
        p, x = start_state(g, seed["node"].to_numpy(), seed["mass"].to_numpy(), "float")
        owner = np.repeat(np.arange(len(g.nodes)), np.diff(g.start))
        t = g.weight / np.maximum(g.wdeg, 1)[owner]
        left = float(x.sum())
        while left > tol:
            p += (1 - walk_prob) * x
            x = walk_prob * np.bincount(g.near, weights=x[owner] * t, minlength=len(x))
            left *= walk_prob
        on = np.flatnonzero(p)
        return pd.DataFrame({"seed": key[0], "node": g.nodes[on], "p": p[on]})

    return spread(rows).groupBy("seed").applyInPandas(run, "seed long, node long, p double")


def exact_ppr(w: DataFrame, seeds: DataFrame, *, walk_prob: float = 0.98, tol: float = 1e-12, every: int = 8, most_rows: int = BROADCAST_ROWS) -> DataFrame:
    """(seed, node, p) by power iteration until what still walks is below ``tol``; in one task a seed if the graph is small."""
    g = csr_of(w, most_rows)
    if g is not None:
        return _exact_in_kernel(g, seed_rows(seeds), walk_prob, tol)
    deg = w.groupBy("u").agg(F.sum("weight").alias("wdeg"))
    step = materialize(w.join(deg, "u").select("u", "v", (F.col("weight") / F.col("wdeg")).alias("t")), "steps")
    front = seed_rows(seeds).join(deg, F.col("node") == F.col("u"), "left_semi").select("seed", "node", F.col("mass").alias("x"))
    total = front.select("seed", "node", (F.col("x") * (1 - walk_prob)).alias("p"))
    left = 1.0
    k = 0
    while left > tol:
        front = front.join(step, F.col("node") == F.col("u")).groupBy("seed", F.col("v").alias("node")).agg((F.sum(F.col("x") * F.col("t")) * walk_prob).alias("x"))
        total = total.unionByName(front.select("seed", "node", (F.col("x") * (1 - walk_prob)).alias("p"))).groupBy("seed", "node").agg(F.sum("p").alias("p"))
        left, k = left * walk_prob, k + 1
        if k % every == 0:
            front, total = materialize(front, "front"), materialize(total, "total")
    return total


def check_approximation(exact: DataFrame, approx: DataFrame, w: DataFrame, eps: float, unit: float = UNIT) -> DataFrame:
    """(seed, least, most, ok) of (exact - approximate) / degree over all nodes."""
    deg = w.groupBy("u").agg(F.sum("weight").alias("wdeg"))
    a = approx.select("seed", "node", (F.col("p") / unit).alias("a"))
    gap = exact.join(a, ["seed", "node"], "full").join(deg, F.col("node") == F.col("u"))
    gap = gap.select("seed", ((F.coalesce("p", F.lit(0.0)) - F.coalesce("a", F.lit(0.0))) / F.col("wdeg")).alias("g"))
    out = gap.groupBy("seed").agg(F.min("g").alias("least"), F.max("g").alias("most"))
    return out.withColumn("ok", (F.col("least") >= -1e-9) & (F.col("most") <= eps + 1e-9))


def eps_ladder(mean_degree: float, powers: tuple[int, ...] = (2, 3, 4)) -> list[float]:
    """Tolerances 10^-2, 10^-3, 10^-4 over the mean motif degree."""
    return [10.0**-k / mean_degree for k in powers] if mean_degree > 0 else []


def batches_of(frames: Iterator[pd.DataFrame], rows: int = 50_000) -> Iterator[pd.DataFrame]:
    held, n = [], 0
    for f in frames:
        held.append(f)
        n += len(f)
        if n >= rows:
            yield pd.concat(held)
            held, n = [], 0
    if held:
        yield pd.concat(held)
