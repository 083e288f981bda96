"""Motif conductance of every 1-hop neighbourhood, and seeds from it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import materialize
from .cliques import clique_degrees, clique_subset_counts, columns_of, list_cliques, sorted_cliques
from .coefficients import clustering_coefficient, local_clustering
from .graph import Graph, degrees, ego_members
from .measures import motif_conductance, phi
from .motifs import Motif
from .weights import motif_instances
from .theory import ego_bound_column


def _subset_sum(g: Graph, size: int, j: int, base: DataFrame) -> DataFrame:
    """(node, s): over the j-cliques inside a neighbourhood, how many ``size``-cliques hold each, summed.

    A j-clique inside N(u) goes through u or completes a (j+1)-clique with u.
    """
    counts = clique_subset_counts(g, size, j, base)
    names = [f"s{i + 1}" for i in range(j)]
    through = counts.select(F.explode(F.array(*names)).alias("node"), "n")
    larger = base if j + 1 == size else sorted_cliques(list_cliques(g, j + 1), j + 1)
    cols = columns_of(j + 1)
    faces = larger.select(F.explode(F.array(*(F.struct(F.col(cols[i]).alias("node"), *(F.col(c).alias(names[k]) for k, c in enumerate(x for x in cols if x != cols[i]))) for i in range(j + 1)))).alias("x")).select("x.*")
    opposite = faces.join(counts, names).select("node", "n")
    return through.union(opposite).groupBy("node").agg(F.sum("n").alias("s"))


def ego_terms(g: Graph, size: int) -> DataFrame:
    """(node, size, vol, cut) of every neighbourhood without listing neighbourhoods.

    Inclusion and exclusion over the cliques inside: volume is the first sum, what is
    touched the alternating sum of all, what is inside the last. For an odd size the
    last sum cancels, so cliques of ``size`` are enough.
    """
    g = g.undirected()
    deg = degrees(g, True)
    if size == 2:
        tri = clique_degrees(g, 3).withColumnRenamed("cliques", "t")
        near = ego_members(g).join(deg.select(F.col("node").alias("member"), "deg"), "member").groupBy(F.col("center").alias("node")).agg(F.sum("deg").alias("vol"))
        out = deg.join(near, "node").join(tri, "node", "left")
        return out.select("node", (F.col("deg") + 1).alias("size"), "vol", (F.col("vol") - 2 * (F.col("deg") + F.coalesce("t", F.lit(0)))).alias("cut"))
    base = materialize(sorted_cliques(list_cliques(g, size), size), "cliques")
    sums = deg.select("node", (F.col("deg") + 1).alias("size"))
    mdeg = clique_degrees(g, size, base).withColumnRenamed("cliques", "m")
    first = ego_members(g).join(mdeg.withColumnRenamed("node", "member"), "member").groupBy(F.col("center").alias("node")).agg(F.sum("m").alias("s1"))
    sums = sums.join(first, "node", "left")
    for j in range(2, size):
        sums = sums.join(_subset_sum(g, size, j, base).withColumnRenamed("s", f"s{j}"), "node", "left")
    if size % 2 == 0:
        inner = clique_degrees(g, size, base).withColumnRenamed("cliques", "a").join(clique_degrees(g, size + 1).withColumnRenamed("cliques", "b"), "node", "full")
        sums = sums.join(inner.select("node", (F.coalesce("a", F.lit(0)) + F.coalesce("b", F.lit(0))).alias(f"s{size}")), "node", "left")
    s = lambda j: F.coalesce(F.col(f"s{j}"), F.lit(0))
    cut = s(1)
    for j in range(2, size):
        cut = cut - s(j) if j % 2 == 0 else cut + s(j)
    if size % 2 == 0:
        cut = cut - 2 * s(size)
    return sums.select("node", "size", s(1).alias("vol"), cut.alias("cut"))


def ego_conductance(g: Graph, size: int, method: str = "incl_excl") -> DataFrame:
    """(node, size, cut, vol, phi, bound_applies) of N(node), the node itself included."""
    if method == "direct":
        members = ego_members(g.undirected()).toDF("seed", "node")
        motif = Motif.clique(size)
        t = motif_conductance(motif_instances(g.undirected(), motif), members).select(F.col("seed").alias("node"), "size", "cut", "vol", "total")
    else:
        t = ego_terms(g, size)
        total = clique_degrees(g.undirected(), size).agg(F.coalesce(F.sum("cliques"), F.lit(0)).alias("total"))
        t = t.crossJoin(F.broadcast(total))
    t = t.withColumn("phi", phi(F.col("cut"), F.col("vol"), F.col("total")))
    half = t.agg(F.bool_and(2 * F.col("vol") <= F.col("total")).alias("bound_applies"))
    return t.crossJoin(F.broadcast(half)).select("node", "size", "cut", "vol", "phi", "bound_applies")


def ego_local_minima(g: Graph, size: int, scan: DataFrame | None = None, dedupe: str | None = None) -> DataFrame:
    """(node, phi, size): neighbourhoods no worse than those of any neighbour; undefined ones never compare."""
    e = (ego_conductance(g, size) if scan is None else scan).filter("phi IS NOT NULL").select("node", "phi", "size")
    both = g.both_ways()
    least = both.join(e.select(F.col("node").alias("v"), F.col("phi").alias("p")), "v").groupBy(F.col("u").alias("node")).agg(F.min("p").alias("p"))
    out = e.join(least, "node", "left").filter("p IS NULL OR phi <= p").select("node", "phi", "size")
    if dedupe == "equal_neighborhood":
        sets = ego_members(g).groupBy(F.col("center").alias("node")).agg(F.md5(F.concat_ws(",", F.sort_array(F.collect_set("member")).cast("array<string>"))).alias("h"))
        keep = out.join(sets, "node").groupBy("h").agg(F.min("node").alias("node"))
        out = out.join(keep, "node", "left_semi")
    return out


def best_ego(g: Graph, size: int, scan: DataFrame | None = None) -> DataFrame:
    """One row (node, size, phi): least phi, then fewest nodes, then least id."""
    e = (ego_conductance(g, size) if scan is None else scan).filter("phi IS NOT NULL")
    return e.agg(F.min(F.struct("phi", "size", "node")).alias("b")).select("b.node", "b.size", "b.phi")


def minima_share(g: Graph, size: int, scan: DataFrame | None = None) -> DataFrame:
    n = g.nodes.agg(F.count("*").alias("nodes"))
    m = ego_local_minima(g, size, scan).agg(F.count("*").alias("minima"))
    return n.crossJoin(m).withColumn("share", F.expr("try_divide(minima, nodes)"))


def check_ego_bound(g: Graph, size: int) -> DataFrame:
    """One row (coef, bound, weak_bound, best_phi, bound_applies, holds)."""
    scan = ego_conductance(g, size)
    c = clustering_coefficient(g, size).select("coef")
    strong, weak = ego_bound_column(F.col("coef"))
    out = c.crossJoin(scan.agg(F.min("phi").alias("best_phi"), F.first("bound_applies").alias("bound_applies")))
    out = out.select("coef", strong.alias("bound"), weak.alias("weak_bound"), "best_phi", "bound_applies")
    return out.withColumn("holds", ~F.col("bound_applies") | (F.col("best_phi") <= F.col("bound") + 1e-12))


def check_lemmas(g: Graph, size: int) -> DataFrame:
    """One row (cut_sum, open_wedges, wedges, expectation, holds): cuts of all neighbourhoods against open wedges."""
    cut = ego_conductance(g, size).agg(F.sum("cut").alias("cut_sum"))
    w = local_clustering(g, size).agg(F.sum("wedges").alias("wedges"), F.sum(size * F.col("next_cliques")).alias("closed"))
    out = cut.crossJoin(w).select("cut_sum", (F.col("wedges") - F.col("closed")).alias("open_wedges"), "wedges", F.expr("try_divide(cut_sum, wedges)").alias("expectation"))
    return out.withColumn("holds", F.col("cut_sum") <= F.col("open_wedges"))
