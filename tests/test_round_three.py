from collections import Counter

import pyarrow as pa
import pytest

from motifclust.llm import common
from motifclust.operators import build, push
from motifclust.operators.graph import Graph
from motifclust.operators.motifs import Motif
from motifclust.operators.push import approx_ppr
from motifclust.operators.triangles import triangle_weights
from motifclust.operators.weights import motif_instances, motif_weights


def _arcs(spark):
    arcs = [(a, b) for a in range(14) for b in range(14) if a != b and (a * 7 + b * 5) % 11 < 4] + [(a, b * 10**12) for a in range(4) for b in (1, 2)]
    return Graph.from_edges(spark.createDataFrame(arcs, "src long, dst long"), directed=True)


@pytest.mark.parametrize("motif", [Motif.clique(3), Motif.triangle("cyc"), Motif.triangle("ffl", True)])
def test_triangle_weights_by_blocks(spark, motif):
    """Blocks of a few rows and ids far apart give the weights that the listed triangles give."""
    g = _arcs(spark)
    want = Counter()
    for r in motif_instances(g, motif).collect():
        want.update({(x, y): r["n"] for x in r["nodes"] for y in r["nodes"] if x != y})
    rows = triangle_weights(g if motif.triangle_kind else g.undirected(), motif.triangle_kind, motif.induced, 60).collect()
    assert len(rows) == len(want) and {(r["u"], r["v"]): r["weight"] for r in rows} == want


def test_triangle_weights_shuffle_no_wedges(spark):
    """The weights are written by the tasks that find them: no join of edges with edges is left."""
    plan = motif_weights(_arcs(spark), Motif.clique(3))._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Exchange" not in plan


def test_fetching_asks_for_rows_of_active_nodes_only(spark, monkeypatch):
    star = [(0, k) for k in range(1, 30)] + [(k, k + 100) for k in range(1, 30)]
    w = motif_weights(Graph.from_edges(spark.createDataFrame(star, "src long, dst long")), Motif.edge())
    asked = []
    monkeypatch.setattr(push, "rows_from", lambda w, nodes, f=getattr(push, "rows_from", None): asked.append(nodes.count()) or f(w, nodes))
    seeds = spark.createDataFrame([(0,)], "node long")
    got = approx_ppr(w, seeds, eps=0.03, schedule="fetch_push").select("node", "p", "r", "pushes").collect()
    assert asked == [1]  # the 29 neighbours keep less than the tolerance: nobody needs their rows
    assert sorted(got) == sorted(approx_ppr(w, seeds, eps=0.03, schedule="kernel").select("node", "p", "r", "pushes").collect())


def test_coorder_edges_are_written_as_they_are_found(spark, tmp_path):
    rows = [(1, 5), (1, 6), (1, 5), (2, 6), (2, 5), (2, None), (None, 7), (3, 8)]
    spark.createDataFrame(rows, "l_orderkey long, l_partkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    g = build.part_coorder_graph(spark, str(tmp_path))
    assert [tuple(r) for r in g.edges.collect()] == [(5, 6)]
    assert sorted(r[0] for r in g.nodes.collect()) == [5, 6, 7, 8]


@pytest.mark.parametrize("shift", [0, 10**13])
def test_an_entry_that_travels_takes_eight_bytes(spark, shift):
    rows = [(a + shift, b + shift, 1 + (a + b) % 3) for a in range(6) for b in range(6) if a != b]
    g = push.csr_of(spark.createDataFrame(rows, "u long, v long, weight long"))
    assert g.near.dtype.itemsize + g.weight.dtype.itemsize == 8
    assert g.nodes.tolist() == [k + shift for k in range(6)] and g.wdeg.tolist() == [sum(w for u, _, w in rows if u == k + shift) for k in range(6)]


def test_slices_give_back_what_a_task_has_freed(monkeypatch):
    calls = []
    monkeypatch.setattr(common, "give_back", lambda f=common.give_back: calls.append(f()))
    batch = pa.RecordBatch.from_arrays([pa.array(["a", None, "bcd"])], ["text"])
    assert [r for part in common.slices(iter([batch]), "text", 2) for r in part.column("text").to_pylist()] == ["a", None, "bcd"]
    assert len(calls) == 2  # before the first batch and after the last
