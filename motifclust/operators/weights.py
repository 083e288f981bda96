"""Instances of motifs, the weighted graph they make, and its degrees."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .cliques import columns_of, list_cliques
from .generators import coin
from .graph import Graph, degrees
from .motifs import Mixture, Motif, census_table
from .triangles import triangle_weights


def triangle_census(g: Graph, induced: bool = False, ffl_count: str = "subgraph") -> DataFrame:
    """(a, b, c, code, n_any, n_cyc, n_ffl) of every triangle of the undirected graph, a < b < c."""
    state = g.edges.groupBy(F.least("src", "dst").alias("x"), F.greatest("src", "dst").alias("y")).agg(
        F.sum(F.when(F.col("src") < F.col("dst"), 1).otherwise(2)).cast("int").alias("s")
    )
    t = F.array_sort(F.array("v1", "v2", "v3"))
    tri = list_cliques(g.undirected(), 3).select(t[0].alias("a"), t[1].alias("b"), t[2].alias("c"))
    side = lambda x, y: state.select(F.col("x").alias(x), F.col("y").alias(y), F.col("s").alias(f"s_{x}{y}"))
    coded = tri.join(side("a", "b"), ["a", "b"]).join(side("b", "c"), ["b", "c"]).join(side("a", "c"), ["a", "c"])
    coded = coded.select("a", "b", "c", (F.col("s_ab") + 4 * F.col("s_bc") + 16 * F.col("s_ac")).alias("code"))
    rows = census_table(induced, ffl_count)  # 27 rows, whatever the data
    lookup = g.edges.sparkSession.createDataFrame(list(rows), "code int, n_any long, n_cyc long, n_ffl long")
    return coded.join(F.broadcast(lookup), "code").select("a", "b", "c", "code", "n_any", "n_cyc", "n_ffl")


def match_pattern(g: Graph, motif: Motif) -> DataFrame:
    """(v1..vk, n): node sets that hold the pattern, ascending, and in how many ways (automorphic ones once)."""
    if motif.directed and not g.directed:
        raise ValueError("a directed pattern needs a directed graph")
    arcs = g.edges if motif.directed else g.both_ways().toDF("src", "dst")
    has = {(a, b) for a, b in motif.arcs} | (set() if motif.directed else {(b, a) for a, b in motif.arcs})
    out, bound = None, []
    todo = sorted(motif.arcs)
    while todo:  # connected order: each arc touches what is bound
        a, b = next(((a, b) for a, b in todo if not bound or a in bound or b in bound))
        todo.remove((a, b))
        step = arcs.select(F.col("src").alias(f"n{a}"), F.col("dst").alias(f"n{b}"))
        if out is None:
            out = step
        else:
            shared = [f"n{x}" for x in (a, b) if x in bound]
            out = out.join(step, shared, "left_semi" if len(shared) == 2 else "inner")
        for new in (x for x in (a, b) if x not in bound):
            for old in bound:
                out = out.filter(F.col(f"n{new}") != F.col(f"n{old}"))
            bound.append(new)
    if motif.induced:
        for a in range(motif.k):
            for b in range(motif.k):
                if a != b and (a, b) not in has and (motif.directed or a < b):
                    out = out.join(arcs.select(F.col("src").alias(f"n{a}"), F.col("dst").alias(f"n{b}")), [f"n{a}", f"n{b}"], "left_anti")
    s = F.array_sort(F.array(*(f"n{i}" for i in range(motif.k))))
    sets = out.select(s.alias("s")).groupBy("s").agg((F.count("*") / motif.automorphisms()).cast("long").alias("n"))
    return sets.select(*(F.col("s")[i].alias(f"v{i + 1}") for i in range(motif.k)), "n")


def motif_instances(g: Graph, motif: Motif | Mixture) -> DataFrame:
    """(nodes, n): instances as arrays of node ids with multiplicity; derived, not meant to be stored."""
    if isinstance(motif, Mixture):
        parts = [motif_instances(g, m).withColumn("n", F.col("n") * times) for m, times in motif.parts]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out
    if motif.k == 2 and not motif.directed:
        return g.undirected().edges.select(F.array("src", "dst").alias("nodes"), F.lit(1).cast("long").alias("n"))
    if motif.triangle_kind:
        t = triangle_census(g, motif.induced)
        return t.filter(F.col(f"n_{motif.triangle_kind}") > 0).select(F.array("a", "b", "c").alias("nodes"), F.col(f"n_{motif.triangle_kind}").alias("n"))
    if motif.is_clique:
        return list_cliques(g.undirected(), motif.k).select(F.array(*columns_of(motif.k)).alias("nodes"), F.lit(1).cast("long").alias("n"))
    found = match_pattern(g, motif)
    return found.select(F.array(*columns_of(motif.k)).alias("nodes"), "n")


def size_of(motif: Motif | Mixture) -> int:
    return max(m.k for m, _ in motif.parts) if isinstance(motif, Mixture) else motif.k


def motif_weights(g: Graph, motif: Motif | Mixture) -> DataFrame:
    """(u, v, weight) in both directions: instances that hold both nodes, summed as they are found."""
    if isinstance(motif, Motif) and motif.k == 2:
        return g.both_ways().withColumn("weight", F.lit(1).cast("long"))
    if isinstance(motif, Mixture):
        parts = [motif_weights(g, m).withColumn("weight", F.col("weight") * times) for m, times in motif.parts]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out.groupBy("u", "v").agg(F.sum("weight").alias("weight"))
    if motif.triangle_kind or (motif.is_clique and motif.k == 3):
        return triangle_weights(g if motif.triangle_kind else g.undirected(), motif.triangle_kind, motif.induced)
    inst = motif_instances(g, motif)
    pair = lambda i, j: F.struct(F.least(F.col("nodes")[i], F.col("nodes")[j]).alias("u"), F.greatest(F.col("nodes")[i], F.col("nodes")[j]).alias("v"))
    pairs = inst.select(F.explode(F.array(*(pair(i, j) for i, j in combinations(range(motif.k), 2)))).alias("x"), "n")
    half = pairs.groupBy("x.u", "x.v").agg(F.sum("n").alias("weight"))
    flip = F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))
    return half.select(F.explode(flip).alias("y"), "weight").select("y.u", "y.v", "weight")


def motif_degrees(w: DataFrame, k: int) -> DataFrame:
    """(u, wdeg, mdeg): weighted degree, and instances that hold the node (each counts k-1 times in it)."""
    d = w.groupBy("u").agg(F.sum("weight").alias("wdeg"))
    return d.withColumn("mdeg", F.expr(f"wdeg div {k - 1}"))


def total_volume(w: DataFrame) -> DataFrame:
    """One row: the sum of all weighted degrees."""
    return w.agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("total"))


def save_weights(w: DataFrame, name: str, buckets: int = 64) -> None:
    """Weights as a table bucketed and sorted by ``u``: written once, read for every seed."""
    w.select("u", "v", "weight").write.mode("overwrite").bucketBy(buckets, "u").sortBy("u").saveAsTable(name)


def load_weights(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def local_motif_weights(g: Graph, frontier: DataFrame, size: int = 3) -> DataFrame:
    """(u, v, weight) for u in ``frontier`` (node) only: cliques with one member pinned, without the whole weight graph."""
    f = frontier.select(F.col(frontier.columns[0]).alias("u")).distinct()
    both = g.both_ways()
    mine = both.join(f, "u", "left_semi")
    if size == 2:
        return mine.withColumn("weight", F.lit(1).cast("long"))
    near = mine.select("u", F.col("v").alias("x"))
    e = g.undirected().edges
    pair = near.join(e.select(F.col("src").alias("x"), F.col("dst").alias("y")), "x").join(near.withColumnRenamed("x", "y"), ["u", "y"], "left_semi")
    if size == 3:
        return pair.select("u", F.explode(F.array("x", "y")).alias("v")).groupBy("u", "v").agg(F.count("*").alias("weight"))
    if size != 4:
        raise ValueError("pinned cliques of 2, 3 or 4 nodes")
    step = pair.select("u", F.col("x").alias("y"), F.col("y").alias("z"))
    quad = pair.join(step, ["u", "y"]).join(pair.select("u", "x", F.col("y").alias("z")), ["u", "x", "z"], "left_semi")
    return quad.select("u", F.explode(F.array("x", "y", "z")).alias("v")).groupBy("u", "v").agg(F.count("*").alias("weight"))


def estimate_clique_volume(g: Graph, size: int, method: str = "edge", rate: float = 0.5, colors: int = 2, salt: str = "s") -> DataFrame:
    """One row (method, cliques_found, estimate of the clique volume): size times the estimated number of cliques.

    ``edge`` keeps edges by a coin; ``color`` keeps edges whose ends have one colour;
    ``wedge`` (triangles) keeps wedges by a coin and scales by the share that is closed.
    """
    g = g.undirected()
    if method == "edge":
        kept = Graph(g.edges.filter(coin(salt, F.col("src"), F.col("dst")) < rate), g.nodes)
        scale = rate ** -(size * (size - 1) // 2)
    elif method == "color":
        color = lambda c: F.floor(coin(salt, F.col(c)) * colors)
        kept = Graph(g.edges.filter(color("src") == color("dst")), g.nodes)
        scale = float(colors ** (size - 1))
    elif method == "wedge":
        if size != 3:
            raise ValueError("wedges estimate triangles")
        both = g.both_ways()
        wedge = both.select("u", F.col("v").alias("x")).join(both.select("u", F.col("v").alias("y")), "u").filter("x < y").filter(coin(salt, F.col("u"), F.col("x"), F.col("y")) < rate)
        shut = wedge.join(g.edges.select(F.col("src").alias("x"), F.col("dst").alias("y"), F.lit(1).alias("shut")), ["x", "y"], "left")
        every = degrees(g).agg(F.sum(F.expr("deg * (deg - 1) / 2")).alias("w"))
        return shut.agg(F.count("*").alias("n"), F.count("shut").alias("cliques_found")).crossJoin(every).select(
            F.lit(method).alias("method"), "cliques_found", (F.col("w") * F.expr("try_divide(cliques_found, n)")).alias("estimate")
        )
    else:
        raise ValueError(method)
    return list_cliques(kept, size).agg(F.count("*").alias("cliques_found")).select(
        F.lit(method).alias("method"), "cliques_found", (F.col("cliques_found") * F.lit(scale * size)).alias("estimate")
    )
