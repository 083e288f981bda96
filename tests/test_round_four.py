"""What the third round of review found: graph queries that took too long."""

import numpy as np
import pyarrow as pa
import pytest

from motifclust.operators import cluster, kernel, triangles
from motifclust.operators.cluster import Weighted, local_cluster
from motifclust.operators.graph import Graph
from motifclust.operators.motifs import Motif
from motifclust.operators.weights import motif_weights


def _random(nodes: int, pairs: int, most: int, seed: int = 4) -> kernel.Csr:
    rng = np.random.default_rng(seed)
    e = np.unique(np.sort(rng.integers(0, nodes, (pairs, 2)), axis=1), axis=0)
    e = e[e[:, 0] != e[:, 1]]
    w = rng.integers(1, most + 1, len(e))
    return kernel.Csr.build(np.concatenate([e[:, 0], e[:, 1]]) * 7, np.concatenate([e[:, 1], e[:, 0]]) * 7, np.concatenate([w, w]))


@pytest.mark.parametrize("most", [1, 40])
def test_rows_by_parts_give_the_whole_numbers_of_one_part(monkeypatch, most):
    ends = []
    monkeypatch.setattr(kernel, "DENSE_ENTRIES", 0)  # rounds over rows only
    for part, long_row in ((1 << 15, 32), (16, 1), (40, 10**9)):
        monkeypatch.setattr(kernel, "PART", part)
        monkeypatch.setattr(kernel, "LONG_ROW", long_row)
        g, work, found = _random(300, 1500, most), kernel.Work(), []
        p, r = np.zeros(len(g.nodes), np.int64), np.zeros(len(g.nodes), np.int64)
        r[5] = kernel.UNIT
        for eps in (1e-4, 1e-5):
            assert kernel.push_fixed(g, p, r, eps, 0.98, work)
            found += [x.tolist() for x in kernel.sweep(g, p, work.nodes())]
        assert p.sum() + r.sum() == kernel.UNIT
        ends.append((p.tolist(), r.tolist(), work.pushes, work.pushed_degree, work.rounds, work.nodes().tolist(), repr(found)))
    assert ends[0] == ends[1] == ends[2]


def test_a_sweep_ends_where_its_first_minimum_is_settled(monkeypatch):
    monkeypatch.setattr(kernel, "PART", 8)
    shorter = 0
    for seed in range(20):
        g, work = _random(60, 150, 3, seed), kernel.Work()
        p, r = np.zeros(len(g.nodes), np.int64), np.zeros(len(g.nodes), np.int64)
        r[seed] = kernel.UNIT
        kernel.push_fixed(g, p, r, 1e-4, 0.98, work)
        whole = kernel.sweep(g, p, work.nodes())
        for low, high in ((1, None), (4, None), (2, 3), (50, None)):
            part = kernel.sweep(g, p, work.nodes(), kernel.settled("first_local_min", low, high))
            k = kernel.choose(whole[3], "first_local_min", low, high)
            assert kernel.choose(part[3], "first_local_min", low, high) == k
            assert all(a[:k].tolist() == b[:k].tolist() for a, b in zip(whole, part, strict=True))
            shorter += len(part[0]) < len(whole[0])
    assert shorter > 20 and kernel.settled("global_min") is None


def test_entries_are_ordered_alike_as_one_number_or_by_place():
    rng = np.random.default_rng(2)
    row, near, weight = rng.integers(0, 50, 400), rng.permutation(400) % 50, np.append(0, rng.integers(0, 9, 399))
    pairs = np.unique(row * 50 + near, return_index=True)[1]
    row, near, weight = row[pairs][::-1], near[pairs][::-1], weight[pairs][::-1]
    one, by_place = kernel._in_order(row, near, weight, 50), kernel._in_order(row, near, weight - 1, 50)
    assert one[0].tolist() == by_place[0].tolist() and one[1].tolist() == by_place[1].tolist()  # a weight below 0 has no place in the number
    assert one[2].tolist() == (by_place[2] + 1).tolist() and one[1].dtype == one[2].dtype == np.int32


def test_kinds_of_triangles_are_found_in_one_pass(spark, monkeypatch):
    arcs = [(a, b) for a in range(14) for b in range(14) if a != b and (a * 7 + b * 5) % 11 < 4]
    g = Graph.from_edges(spark.createDataFrame(arcs, "src long, dst long"), directed=True)
    kinds = ("any", "cyc", "ffl")
    want = {k: sorted(map(tuple, motif_weights(g, Motif.triangle(k)).collect())) for k in kinds}
    made = []
    monkeypatch.setattr(triangles, "neighbour_rows", lambda g, f=triangles.neighbour_rows: made.append(1) or f(g))
    got = dict(Weighted.of_each(g, {"edge": Motif.edge(), **{k: Motif.triangle(k) for k in kinds}}))
    assert list(got) == ["edge", *kinds] and len(made) == 1
    for k in kinds:
        assert sorted(map(tuple, got[k].weights.collect())) == want[k]
        assert got[k].mean_weighted_degree == Weighted.of(g, Motif.triangle(k)).mean_weighted_degree
    assert want["cyc"] and want["cyc"] != want["ffl"]


def test_seeds_of_a_task_are_handed_over_in_batches(spark):
    g = Graph.from_edges(spark.createDataFrame([(a, b) for a in range(6) for b in range(6) if a < b] + [(5, 6), (6, 7), (6, 8), (7, 8)], "src long, dst long"))
    seeds = spark.createDataFrame([(1, 0), (1, 3), (2, 7), (3, 99), (4, 8)], "seed long, node long")
    out = local_cluster(g, Motif.clique(3), seeds, eps=1e-3)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "FlatMapGroups" not in plan
    key = lambda r: (r["seed"], r["rank"])
    assert sorted(out.collect(), key=key) == sorted(local_cluster(g, Motif.clique(3), seeds, eps=1e-3, most_rows=0).collect(), key=key)
    lone = out.filter("seed = 3").collect()
    assert [(r["node"], r["size"], r["no_motif"], r["phi"], r["eps"]) for r in lone] == [(99, 1, True, None, None)]


def test_a_seed_may_go_on_in_the_next_batch():
    rows = [(1, 10, 0.5), (1, 11, 0.25), (1, 12, 0.25), (2, 20, 1.0), (3, 30, 1.0)]
    parts = [rows[:2], rows[2:3], [], rows[3:]]
    batches = (pa.RecordBatch.from_arrays([pa.array([x[k] for x in part], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.float64()))], ["seed", "node", "mass"]) for part in parts)
    got = [(s, n.tolist(), m.tolist()) for s, n, m in cluster._by_seed(batches)]
    assert got == [(1, [10, 11, 12], [0.5, 0.25, 0.25]), (2, [20], [1.0]), (3, [30], [1.0])]


@pytest.mark.parametrize("most", [1, 3, 10**6])
def test_rounds_over_all_entries_look_shares_up_by_slot(monkeypatch, most):
    """Entries of a node with equal weights are one slot; rows may be empty, and nodes may gain nothing."""
    g = _random(80, 900, most)
    keep = np.arange(80) % 9 != 0  # rows that are not there, as in a graph of fetched rows
    entry = np.concatenate([np.arange(a, b) for a, b, k in zip(g.start[:-1], g.start[1:], keep, strict=True) if k])
    entry = entry[g.near[entry] != 7]
    row = np.repeat(np.arange(80), np.diff(g.start))[entry]
    wdeg = np.bincount(row, weights=g.weight[entry], minlength=80).astype(np.int64)
    g = kernel.Csr(g.nodes, np.searchsorted(row, np.arange(81)), g.near[entry], g.weight[entry], wdeg, int(wdeg.sum()))
    monkeypatch.setattr(kernel, "PART", 64)
    active = np.flatnonzero(keep)[::2]
    rest = np.random.default_rng(1).integers(1, 10**9, len(active))
    ends = []
    for rounds in (0, kernel.ROUNDS_BEFORE):
        g.dense_rounds = rounds
        ends.append([x.tolist() for x in kernel._send_all(g, active, rest)])
    assert ends[0] == ends[1] and sum(ends[1][0]) == sum(ends[1][1]) > 0
    assert len(g.columns().owner) == len(np.unique(row * (most + 1) + g.weight)) and ends[1][1][7] == 0
