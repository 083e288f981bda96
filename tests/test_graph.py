"""Worked examples, identities and invariants of the graph operators."""

import collections
from itertools import combinations
from math import comb

import numpy as np
import pytest
from pyspark.sql import functions as F

from motifclust.operators.accuracy import mean_best_f1, rank_test, relative_gain, set_scores
from motifclust.operators.cliques import list_cliques
from motifclust.operators.cluster import local_cluster
from motifclust.operators.coefficients import clustering_coefficient, local_clustering, wedge_distribution
from motifclust.operators.ego import check_ego_bound, check_lemmas, ego_conductance, ego_local_minima
from motifclust.operators.generators import group_sizes, overlapping_members
from motifclust.operators.graph import Graph, node_components
from motifclust.operators.kernel import UNIT, Csr, Work, choose, push_fixed, sweep
from motifclust.operators.measures import conductance, motif_conductance, motif_conductance_by_weights, phi_properties
from motifclust.operators.motifs import Mixture, Motif, census_table
from motifclust.operators.profiles import community_profile, profile_gap
from motifclust.operators.push import approx_ppr, check_approximation, exact_ppr, push_stats
from motifclust.operators.spectral import second_vector, spectral_sweep
from motifclust.operators.sweep import best_prefix, sweep_order, sweep_profile
from motifclust.operators.theory import ego_bound, inverse_mixing_time, quality_bound, seed_core, theory_params
from motifclust.operators.weights import estimate_clique_volume, match_pattern, motif_degrees, motif_instances, motif_weights, triangle_census
from motifclust.scratch import materialize


def graph(spark, edges, directed=False):
    return Graph.from_edges(spark.createDataFrame(edges, "src long, dst long"), directed=directed)


def complete(first, n):
    return list(combinations(range(first, first + n), 2))


@pytest.fixture(scope="module")
def random_graph(spark):
    rng = np.random.default_rng(3)
    edges = [(a, b) for a, b in combinations(range(40), 2) if rng.random() < (0.5 if a // 10 == b // 10 else 0.06)]
    return graph(spark, edges)


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_dirty_edges_become_a_simple_graph(spark):
    g = graph(spark, [(1, 2), (2, 1), (1, 1), (None, 3), (2, 3)])
    assert rows(g.edges) == [(1, 2), (2, 3)]
    assert rows(Graph.from_edges(spark.createDataFrame([], "src long, dst long")).edges) == []


def test_full_triangle_counts(spark):
    arcs = [(a, b) for a in (1, 2, 3) for b in (1, 2, 3) if a != b]
    g = graph(spark, arcs, directed=True)
    assert triangle_census(g).select("n_any", "n_cyc", "n_ffl").collect()[0] == (1, 2, 6)
    assert triangle_census(g, ffl_count="printed").first()["n_ffl"] == 2
    assert triangle_census(g, induced=True).first()["n_ffl"] == 0
    cycle = triangle_census(graph(spark, [(1, 2), (2, 3), (3, 1)], directed=True)).first()
    assert (cycle["n_cyc"], cycle["n_ffl"]) == (1, 0)
    loop = triangle_census(graph(spark, [(1, 2), (2, 3), (1, 3)], directed=True)).first()
    assert (loop["n_cyc"], loop["n_ffl"]) == (0, 1)
    assert len(census_table()) == 27


@pytest.mark.parametrize("method", ["join", "intersect"])
def test_cliques_of_complete_graphs(spark, method):
    g = graph(spark, complete(0, 6))
    for k in (2, 3, 4, 5):
        assert list_cliques(g, k, method).count() == comb(6, k)


def test_triangles_against_brute_force(spark, random_graph):
    e = {tuple(x) for x in rows(random_graph.edges)}
    want = {t for t in combinations(range(40), 3) if all(p in e for p in combinations(t, 2))}
    for method in ("join", "intersect"):
        assert {tuple(sorted(r)) for r in list_cliques(random_graph, 3, method).collect()} == want


def test_pattern_matcher_equals_cliques_and_finds_cycles(spark, random_graph):
    tri = match_pattern(random_graph, Motif.pattern(((0, 1), (1, 2), (0, 2))))
    assert tri.count() == list_cliques(random_graph, 3).count()
    square = graph(spark, [(1, 2), (2, 3), (3, 4), (1, 4)])
    ring = Motif.pattern(((0, 1), (1, 2), (2, 3), (0, 3)), induced=True)
    assert rows(match_pattern(square, ring)) == [(1, 2, 3, 4, 1)]
    assert match_pattern(graph(spark, complete(0, 4)), ring).count() == 0


def test_weights_mean_motif_conductance_for_three_nodes(spark, random_graph):
    sets = spark.createDataFrame([(s, n) for s in range(3) for n in range(40) if (n * 7 + s * 3) % 5 < 2], "seed long, node long")
    m = Motif.clique(3)
    by_w = motif_conductance_by_weights(motif_weights(random_graph, m), sets).select("seed", "cut", "vol", "phi")
    by_i = motif_conductance(motif_instances(random_graph, m), sets).select("seed", "cut", "vol", "phi")
    assert rows(by_w) == rows(by_i)
    assert all(r["ok"] for r in phi_properties(random_graph, sets).collect())


def test_mixtures_add(spark, random_graph):
    mix = motif_weights(random_graph, Mixture(((Motif.edge(), 1), (Motif.clique(3), 2)))).agg(F.sum("weight")).first()[0]
    edge, tri = (motif_weights(random_graph, m).agg(F.sum("weight")).first()[0] for m in (Motif.edge(), Motif.clique(3)))
    assert mix == edge + 2 * tri


def test_two_cliques_and_a_bridge(spark):
    g = graph(spark, [*complete(0, 5), *complete(5, 5), (4, 5)])
    sets = spark.createDataFrame([(0, n) for n in range(5)], "seed long, node long")
    assert conductance(motif_weights(g, Motif.edge()), sets).first()["phi"] == pytest.approx(1 / 21)
    assert conductance(motif_weights(g, Motif.clique(3)), sets).first()["phi"] == 0
    members = rows(local_cluster(g, Motif.clique(3), spark.createDataFrame([(2,)], "seed long")).select("node"))
    assert members == [(n,) for n in range(5)]


def test_push_schedules_agree_and_mass_is_kept(spark, random_graph):
    w = motif_weights(random_graph, Motif.clique(3))
    seeds = spark.createDataFrame([(0,), (17,)], "seed long")
    cols = ("seed", "node", "p", "r", "pushes", "rounds")
    eps = 1e-3  # few rounds, so that the one-join-a-round schedule stays cheap
    kernel = rows(approx_ppr(w, seeds, walk_prob=0.7, eps=eps, schedule="kernel").select(*cols))
    assert kernel == rows(approx_ppr(w, seeds, walk_prob=0.7, eps=eps, schedule="fetch_push").select(*cols))
    assert kernel == rows(approx_ppr(w, seeds, walk_prob=0.7, eps=eps, schedule="bsp").select(*cols))
    for s in (0, 17):
        assert sum(p + r for seed, _, p, r, _, _ in kernel if seed == s) == UNIT


def test_push_is_accurate_and_its_work_is_bounded(spark, random_graph):
    w = motif_weights(random_graph, Motif.clique(3))
    seeds = spark.createDataFrame([(3,)], "seed long")
    for eps in (1e-3, 1e-4):
        ppr = approx_ppr(w, seeds, eps=eps)
        assert check_approximation(exact_ppr(w, seeds), ppr, w, eps).first()["ok"]
        s = push_stats(ppr).first()
        assert s["support"] <= 1 / (eps * 0.02) and s["pushed_degree"] <= 2 / (eps * 0.02)
        left = ppr.join(motif_degrees(w, 3), F.col("u") == F.col("node")).filter(F.col("r") >= eps * 1e12 * F.col("wdeg"))
        assert left.count() == 0


def test_seed_without_instance_returns_itself(spark):
    g = graph(spark, [*complete(0, 4), (3, 9)])
    row = local_cluster(g, Motif.clique(3), spark.createDataFrame([(9,)], "seed long")).collect()
    assert [(r["node"], r["no_motif"], r["phi"]) for r in row] == [(9, True, None)]


def test_sweep_profile_equals_measured_conductance(spark, random_graph):
    w = motif_weights(random_graph, Motif.clique(3))
    ppr = approx_ppr(w, spark.createDataFrame([(5,)], "seed long"), eps=1e-4)
    order = sweep_order(ppr, motif_degrees(w, 3), float(UNIT))
    profile = {r["k"]: r for r in sweep_profile(order, w).collect()}
    prefixes = [(k, n) for _, rank, n, _, _ in rows(order) for k in range(rank, len(profile) + 1)]
    for r in conductance(w, spark.createDataFrame(prefixes, "seed long, node long")).collect():
        assert (profile[r["seed"]]["cut"], profile[r["seed"]]["vol"]) == (r["cut"], r["vol"])


@pytest.mark.parametrize(("phis", "first", "best"), [([1, 0.5, 0.7, 0.1], 2, 4), ([1, 0.8, 0.6], 3, 3), ([0.5, 0.5, 0.9], 2, 1), ([0.3], 1, 1), ([1, 0.4, 0.4, 0.6], 3, 2)])
def test_cut_rules(spark, phis, first, best):
    profile = spark.createDataFrame([(1, k + 1, k, 0, 0, float(p)) for k, p in enumerate(phis)], "seed long, k int, node long, cut long, vol long, phi double")
    assert best_prefix(profile, "first_local_min").first()["size"] == first == choose(np.array(phis, float), "first_local_min")
    assert best_prefix(profile, "global_min").first()["size"] == best == choose(np.array(phis, float), "global_min")


def test_coefficients(spark, random_graph):
    assert [clustering_coefficient(graph(spark, complete(0, 6)), k).first()["coef"] for k in (2, 3, 4)] == [1, 1, 1]
    assert clustering_coefficient(graph(spark, [(1, 2), (2, 3), (3, 4), (1, 4)]), 2).first()["coef"] == 0
    for k in (2, 3):
        mean = wedge_distribution(random_graph, k).agg(F.sum(F.col("share") * F.col("coef"))).first()[0]
        assert mean == pytest.approx(clustering_coefficient(random_graph, k).first()["coef"])
    assert local_clustering(random_graph, 2).filter("coef > 1").count() == 0


@pytest.mark.parametrize("k", [2, 3, 4])
def test_ego_scan_without_listing(random_graph, k):
    cols = ("node", "size", "cut", "vol", "phi")
    assert rows(ego_conductance(random_graph, k).select(*cols)) == rows(ego_conductance(random_graph, k, "direct").select(*cols))
    assert check_lemmas(random_graph, k).first()["holds"]
    assert check_ego_bound(random_graph, k).first()["holds"]


def test_union_of_cliques_has_free_neighborhoods(spark):
    g = graph(spark, [*complete(0, 4), *complete(10, 4), *complete(20, 4)])
    assert {r["phi"] for r in ego_conductance(g, 3).collect()} == {0.0}
    assert ego_local_minima(g, 3).count() == 12
    assert ego_local_minima(g, 3, dedupe="equal_neighborhood").count() == 3
    assert rows(node_components(g).groupBy("component").count()) == [(0, 4), (10, 4), (20, 4)]


def test_bound_values():
    assert ego_bound(0.30)[0] == pytest.approx(0.963, abs=1e-3)
    assert ego_bound(1.0) == (0.0, 0.0)


def test_spectral_sweep_finds_the_planted_cut(spark):
    g = graph(spark, [*complete(0, 6), *complete(6, 6), (5, 6)])
    best, _ = spectral_sweep(motif_weights(g, Motif.edge()))
    row = best.first()
    assert (row["size"], row["cut"]) == (6, 1)


@pytest.mark.parametrize(("most_rows", "tol"), [(10**6, 1e-9), (0, 1e-3)])
def test_second_vector_against_dense_algebra(spark, most_rows, tol):
    rng = np.random.default_rng(3)
    edges = [(a, b) for a in range(14) for b in range(a) if rng.random() < (0.7 if (a < 7) == (b < 7) else 0.08)]
    g = graph(spark, [*edges, (50, 51)])  # and a small component beside it
    w = motif_weights(g, Motif.edge())
    x, value = second_vector(w, tol, most_rows=most_rows)
    m = np.zeros((14, 14))
    for a, b in edges:
        m[a, b] = m[b, a] = 1
    d = m.sum(1)
    values, vectors = np.linalg.eigh(m / np.sqrt(np.outer(d, d)))
    assert value == pytest.approx(0.5 + 0.5 * values[-2], abs=tol)
    got = {r["u"]: r["x"] for r in x.collect()}
    assert set(got) == set(range(14))
    mine = np.array([got[k] for k in range(14)])
    assert abs(mine @ vectors[:, -2]) / np.linalg.norm(mine) == pytest.approx(1, abs=10 * tol)


def test_push_and_clusters_agree_on_both_sides_of_the_size_bound(spark):
    """Kernel, fetching and rounds, started cold or from a coarser tolerance; and whole clusters of a ladder."""
    rng = np.random.default_rng(4)
    g = graph(spark, [(a, b) for a in range(30) for b in range(a) if rng.random() < (0.5 if a % 3 == b % 3 else 0.05)])
    w = motif_weights(g, Motif.clique(3)).cache()
    seeds = spark.createDataFrame([(3,), (11,)], "node long")
    names = ["seed", "node", "p", "r", "pushes", "pushed_degree", "rounds"]
    seen = []
    for schedule in ("kernel", "fetch_push", "bsp"):
        coarse = materialize(approx_ppr(w, seeds, walk_prob=0.5, eps=1e-2, schedule=schedule))
        seen.append((rows(coarse.select(names)), rows(approx_ppr(w, seeds, walk_prob=0.5, eps=2e-3, schedule=schedule, start=coarse).select(names))))
    assert seen[0] == seen[1] == seen[2]
    with pytest.raises(ValueError):
        approx_ppr(w, seeds, schedule="kernel", most_rows=5)
    small, large = (rows(local_cluster(g, Motif.clique(3), seeds, walk_prob=0.5, eps=[1e-2, 2e-3], most_rows=n)) for n in (10**6, 5))
    assert small == large and small


def test_group_sizes_and_overlapping_members(spark):
    for n in (150, 1000, 4000):
        sizes = group_sizes(n + n // 2, "s")
        assert sum(sizes) == n + n // 2 and min(sizes) >= 20 and max(sizes) <= 50
    assert 43 <= len(group_sizes(1500, "s")) <= 50
    m = overlapping_members(spark.range(1000).toDF("node"), "s")
    of_node = collections.Counter(r["k"] for r in m.groupBy("node").agg(F.count("*").alias("k")).collect())
    assert set(of_node) == {1, 2} and 480 <= of_node[2] <= 500
    assert all(17 <= r["n"] <= 50 for r in m.groupBy("community").agg(F.count("*").alias("n")).collect())


def test_scores_and_rank_test(spark):
    c = spark.createDataFrame([(1, 1), (1, 2), (1, 9), (2, 2), (2, 1)], "seed long, node long")
    t = spark.createDataFrame([(7, 1), (7, 2)], "community long, node long")
    assert {(r["seed"], r["f1"]) for r in set_scores(c, t).collect()} == {(1, 0.8), (2, 1.0)}
    assert mean_best_f1(c, t).first()["f1"] == 1.0
    s = spark.createDataFrame([(0.1, True), (0.2, True), (0.2, False), (0.3, False)], "phi double, is_minimum boolean")
    assert rank_test(s).first()["u"] == 0.5
    many = spark.createDataFrame([(i / 100, i < 30) for i in range(100)], "phi double, is_minimum boolean")
    assert rank_test(many).first()["p"] < 1e-10


def test_parameters_of_the_guarantee(spark):
    assert theory_params(50, 0.02) == {"eps_low": 1 / 500, "eps_high": 1 / 250, "walk_prob": 0.98}
    assert quality_bound(0.04, 0.25) == pytest.approx(0.08) and quality_bound(0.04, 1e-4) == pytest.approx(0.2)
    g = graph(spark, [*complete(0, 5), (4, 9)])
    nodes = lambda ids: spark.createDataFrame([(k,) for k in ids], "node long")
    w = motif_weights(g, Motif.clique(3))
    # every node of the five is in six triangles
    assert [tuple(seed_core(w, nodes(range(5)), nodes(good), 3).first()) for good in (range(3), range(2))] == [(30, 18, True), (30, 12, False)]
    # the lazy walk on a complete graph of n nodes has its second value at (1 - 1 / (n - 1)) / 2
    assert inverse_mixing_time(g, nodes(range(5)), Motif.edge()) == pytest.approx(1 - (1 - 1 / 4) / 2, abs=1e-3)


def test_profiles_and_gains(spark):
    sets = spark.createDataFrame([(3, 0.1), (3, 0.2), (5, 0.4), (7, None), (0, 0.1)], "size long, phi double")
    a = community_profile(sets)
    assert rows(a) == [(3, 0.1), (5, 0.4)]
    b = spark.createDataFrame([(3, 1.0), (5, 0.4), (9, 0.1)], "size long, phi double")
    assert tuple(profile_gap(a, b).first()) == pytest.approx((2, 0.5, 1.0))
    pairs = spark.createDataFrame([(1.0, 1.06), (1.0, 1.01), (0.0, 1.0)], "a double, b double")
    assert [r[0] for r in pairs.select(relative_gain(F.col("a"), F.col("b"))).collect()] == [True, False, None]


def test_clique_volume_estimates_without_sampling(spark, random_graph):
    """At rate 1 and with one colour the estimates are exact."""
    want = 3 * list_cliques(random_graph, 3).count()
    for options in ({"method": "edge", "rate": 1.0}, {"method": "color", "colors": 1}, {"method": "wedge", "rate": 1.0}):
        assert estimate_clique_volume(random_graph, 3, **options).first()["estimate"] == pytest.approx(want)


def test_kernel_arrays():
    u, v = np.array([0, 1, 1, 2]), np.array([1, 0, 2, 1])
    g = Csr.build(u, v, np.array([1, 1, 1, 1]))
    p, r = np.zeros(3, np.int64), np.array([UNIT, 0, 0])
    work = Work()
    push_fixed(g, p, r, 1e-3, 0.98, work)
    assert p.sum() + r.sum() == UNIT and work.rounds > 0
    order, cut, vol, phi = sweep(g, p)
    assert vol[-1] == 4 and cut[-1] == 0 and np.isnan(phi[-1])
