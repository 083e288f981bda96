"""What the second round of review found."""

import math

import numpy as np
from pyspark.sql import functions as F

from motifclust.llm.common import perhaps_in
from motifclust.operators import kernel
from motifclust.operators.generators import coin, planted_partition
from motifclust.operators.graph import Graph
from motifclust.plans import queries as q


def test_a_probability_too_small_for_a_double_has_minus_infinity_as_its_logarithm(spark, monkeypatch):
    scan = spark.range(3600).select(F.col("id").alias("node"), (1 + F.col("id") / 3600).alias("phi"), F.lit(2).alias("size"))
    monkeypatch.setattr(q, "g4", lambda s, d: Graph.from_edges(spark.createDataFrame([(0, 1)], "src long, dst long")))
    monkeypatch.setattr(q, "ego_conductance", lambda g, k: scan)
    monkeypatch.setattr(q, "ego_local_minima", lambda g, k, e: e.filter("node < 1800"))
    row = q.rank_test_ego_p(spark, "").first()
    assert row["z"] < -40
    assert row["log_p"] == -math.inf


def test_all_pairs_are_dealt_over_the_cluster_and_drawn_once(spark):
    members = spark.range(0, 120, 1, 1).select(F.col("id").alias("node"), (F.col("id") % 3).alias("community"))
    for p, q_, directed in ((0.3, 0.0125, True), (1.0, 0.0, False), (2.0**-32, 0.5, True), (0.999999, 1e-12, False)):
        g = planted_partition(members, p, q_, "t", directed)
        a, b = members.toDF("src", "ca"), members.toDF("dst", "cb")
        pairs = a.crossJoin(b).filter("src != dst" if directed else "src < dst")
        want = pairs.filter(coin("t", F.col("src"), F.col("dst")) < F.when(F.col("ca") == F.col("cb"), p).otherwise(q_))
        assert sorted(map(tuple, g.edges.collect())) == sorted(map(tuple, want.select("src", "dst").collect()))
        plan = g.edges._jdf.queryExecution().executedPlan().toString()
        assert "RoundRobinPartitioning" in plan  # one partition of members does not hold all pairs
        assert "NestedLoop" not in g.nodes._jdf.queryExecution().executedPlan().toString()  # nor does the node table draw them again
        assert g.nodes.count() == 120


def test_rounds_over_all_entries_give_the_whole_numbers_of_rounds_over_rows(monkeypatch):
    rng = np.random.default_rng(8)
    e = np.unique(np.sort(rng.integers(0, 60, (900, 2)), axis=1), axis=0)
    e = e[e[:, 0] != e[:, 1]]
    w = rng.integers(1, 50, len(e))
    u, v = np.concatenate([e[:, 0], e[:, 1]]), np.concatenate([e[:, 1], e[:, 0]])
    ends, rounds = [], []
    real = kernel._send_all
    monkeypatch.setattr(kernel, "_send_all", lambda *a: rounds.append(1) or real(*a))
    for exact in (kernel.EXACT, 0.0):
        monkeypatch.setattr(kernel, "EXACT", exact)
        g, work = kernel.Csr.build(u, v, np.concatenate([w, w])), kernel.Work()
        p, r = np.zeros(len(g.nodes), np.int64), np.zeros(len(g.nodes), np.int64)
        r[3] = kernel.UNIT
        for eps in (1e-5, 1e-6, 1e-7):
            assert kernel.push_fixed(g, p, r, eps, 0.98, work)
        ends.append((p.tolist(), r.tolist(), work.pushes, work.pushed_degree, work.rounds, work.nodes().tolist()))
        assert p.sum() + r.sum() == kernel.UNIT
    assert rounds and ends[0] == ends[1]


def test_rows_of_no_key_go_before_the_shuffle_and_none_of_a_key(spark):
    rows_, keys = spark.range(40000).select((F.col("id") - 7).alias("k"), F.col("id").alias("x")), spark.range(0, 40000, 97).select((F.col("id") - 7).alias("k"))
    kept = perhaps_in(rows_, keys, "k")
    assert kept.columns == ["k", "x"]
    assert keys.join(kept, "k", "left_anti").isEmpty()
    assert keys.count() <= kept.count() < 1000
