"""Every method, baseline, measure and workload as a query, with SQL that states the same result where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import build
from ..operators.accuracy import ERFC, best_per_community, log10_of, mean_best_f1, rank_test, relative_gain, select_communities, set_scores
from ..operators.build import table
from ..operators.cliques import clique_degrees, clique_subset_counts, list_cliques, sorted_cliques
from ..operators.cluster import Weighted, local_cluster, local_clusters_all
from ..operators.coefficients import clustering_coefficient, local_clustering, wedge_distribution
from ..operators.ego import best_ego, check_ego_bound, check_lemmas, ego_conductance, ego_local_minima, minima_share
from ..operators.generators import mixing_to_q, nation_members, overlapping_benchmark, overlapping_members, planted_partition
from ..operators.graph import Graph, degrees, ego_members, graph_summary, induced_subgraph, largest_component, node_components
from ..operators.measures import compare_conductance, conductance, motif_conductance
from ..operators.motifs import Mixture, Motif
from ..operators.profiles import community_profile, profile_gap, size_phi_distribution
from ..operators.push import approx_ppr, check_approximation, exact_ppr, push_stats
from ..operators.spectral import spectral_sweep
from ..operators.sweep import best_prefix, prefix_members, sweep_order, sweep_profile, sweep_profile_motif
from ..operators.theory import seed_core, theory_params
from ..operators.weights import estimate_clique_volume, local_motif_weights, match_pattern, motif_degrees, motif_instances, motif_weights, triangle_census
from ..scratch import materialize
from ..streaming.incremental import windowed_contacts
from . import sql as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def g4(spark: SparkSession, sf: str) -> Graph:
    """The shared-line graph, written once: most queries read it several times."""
    g = build.document_shared_line_graph(spark, sf)
    edges = materialize(g.edges, "edges")
    return Graph.from_edges(edges)


def _kept(g: Graph) -> Graph:
    return Graph(materialize(g.edges, "edges"), materialize(g.nodes, "nodes"), g.directed)


# graphs ----------------------------------------------------------------------

for _name, _f, _sql in (
    ("coorder_edges", build.part_coorder_graph, S.with_(S.G1)),
    ("supplier_edges", build.supplier_coorder_graph, S.with_(S.G2)),
    ("line_edges", build.document_shared_line_graph, S.with_(S.G4)),
    ("anchor_edges", build.page_shared_anchor_graph, S.with_(S.G6)),
):
    query(_sql + "SELECT src, dst FROM e", _name)(lambda s, d, f=_f: f(s, d).edges)


@query(S.with_(S.G3) + "SELECT src, dst FROM arcs")
def transition_arcs(spark, sf):
    return build.user_transition_graph(spark, sf).edges


@query(
    """SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst,
  row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 12) DESC, b.vec_id) AS r
  FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 10"""
)
def knn_arcs(spark, sf):
    return build.embedding_knn_graph(spark, sf).edges


_TEN = """m AS (SELECT c_custkey AS node, c_nationkey AS community FROM (SELECT c_custkey, c_nationkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS r
  FROM customer) WHERE r <= 50),
full_ AS (SELECT community FROM m GROUP BY community HAVING count(*) = 50 ORDER BY community LIMIT 10),
mem AS (SELECT m.node, m.community FROM m JOIN full_ ON m.community = full_.community)"""
_Q5 = mixing_to_q(0.5, 0.5, 10)


def ten_nations(spark: SparkSession, sf: str) -> DataFrame:
    return nation_members(table(spark, sf, "customer"), 10, 50)


@query(S.with_(_TEN) + f"SELECT a.node AS src, b.node AS dst FROM mem a JOIN mem b ON a.node < b.node WHERE {S.coin_sql('w1', 'a.node', 'b.node')} < CASE WHEN a.community = b.community THEN 0.5 ELSE {_Q5!r} END")
def planted_edges(spark, sf):
    return planted_partition(ten_nations(spark, sf), 0.5, _Q5, "w1").edges


@query(
    S.with_(_TEN, f"pe AS (SELECT a.community AS ca, b.community AS cb FROM mem a JOIN mem b ON a.node < b.node WHERE {S.coin_sql('w1', 'a.node', 'b.node')} < CASE WHEN a.community = b.community THEN 0.5 ELSE {_Q5!r} END)")
    + "SELECT count(*) AS edges, sum(CASE WHEN ca <> cb THEN 1 ELSE 0 END) AS crossing, round(avg(CASE WHEN ca <> cb THEN 1.0 ELSE 0.0 END), 9) AS mixing FROM pe"
)
def planted_mixing(spark, sf):
    m = ten_nations(spark, sf)
    e = planted_partition(m, 0.5, _Q5, "w1").edges
    e = e.join(m.toDF("src", "ca"), "src").join(m.toDF("dst", "cb"), "dst")
    cross = F.when(F.col("ca") != F.col("cb"), 1).otherwise(0)
    return e.agg(F.count("*").alias("edges"), F.sum(cross).alias("crossing"), F.round(F.avg(cross.cast("double")), 9).alias("mixing"))


@query(f"SELECT a.c_custkey AS src, b.c_custkey AS dst FROM customer a JOIN customer b ON a.c_custkey <> b.c_custkey WHERE {S.coin_sql('d1', 'a.c_custkey', 'b.c_custkey')} < CASE WHEN a.c_nationkey = b.c_nationkey THEN 0.3 ELSE 0.0125 END")
def planted_arcs(spark, sf):
    return planted_partition(nation_members(table(spark, sf, "customer")), 0.3, 0.0125, "d1", directed=True).edges


@query()
def overlap_members(spark, sf):
    nodes = table(spark, sf, "customer").select(F.col("c_custkey").alias("node")).orderBy("node").limit(1000)  # the model has 1000 nodes
    return overlapping_members(nodes, "w2")


# graph preliminaries -----------------------------------------------------------


@query(S.with_(S.G4, S.BOTH, S.DEG) + "SELECT node, deg FROM deg")
def node_degrees(spark, sf):
    return degrees(build.document_shared_line_graph(spark, sf))


@query(S.with_(S.G4, S.BOTH, S.DEG) + "SELECT (SELECT count(*) FROM deg) AS nodes, (SELECT count(*) FROM e) AS edges, max(deg) AS max_degree, avg(deg) AS mean_degree FROM deg")
def summary(spark, sf):
    return graph_summary(g4(spark, sf))


@query(S.with_(S.G4, S.BOTH, S.NODES, S.EGO) + "SELECT node AS center, member FROM ego")
def neighborhoods(spark, sf):
    return ego_members(g4(spark, sf))


_COMPONENTS = """WITH RECURSIVE {g}, {b},
reach(node, least) AS (SELECT DISTINCT u, u FROM b UNION SELECT b.v, r.least FROM reach r JOIN b ON b.u = r.node WHERE b.v > r.least)
"""


@query(_COMPONENTS.format(g=S.G4, b=S.BOTH) + "SELECT node, min(least) AS component FROM reach GROUP BY node")
def components(spark, sf):
    return node_components(g4(spark, sf))


@query(
    _COMPONENTS.format(g=S.G4, b=S.BOTH)
    + """, comp AS (SELECT node, min(least) AS component FROM reach GROUP BY node),
best AS (SELECT component FROM comp GROUP BY component ORDER BY count(*) DESC, component LIMIT 1)
SELECT e.src, e.dst FROM e JOIN comp c ON c.node = e.src JOIN best ON best.component = c.component"""
)
def largest_component_edges(spark, sf):
    return largest_component(g4(spark, sf)).edges


@query(S.with_(S.G4) + "SELECT e.src, e.dst FROM e JOIN documents a ON a.doc_id = e.src JOIN documents b ON b.doc_id = e.dst WHERE a.lang = 'en' AND b.lang = 'en'")
def induced_english(spark, sf):
    english = table(spark, sf, "documents").filter("lang = 'en'").select(F.col("doc_id").alias("node"))
    return induced_subgraph(g4(spark, sf), english).edges


# motifs and weights ------------------------------------------------------------


@query(S.with_(S.G4, S.T3) + "SELECT a AS v1, b AS v2, c AS v3 FROM t3")
def triangles(spark, sf):
    return sorted_cliques(list_cliques(g4(spark, sf), 3), 3)


@query(S.with_(S.G4, S.T3, S.K4) + "SELECT a AS v1, b AS v2, c AS v3, d AS v4 FROM k4")
def four_cliques(spark, sf):
    return sorted_cliques(list_cliques(g4(spark, sf), 4, "intersect"), 4)


@query(S.with_(S.G4, S.T3, S.K4) + "SELECT node, count(*) AS cliques FROM (SELECT unnest([a, b, c, d]) AS node FROM k4) GROUP BY node")
def four_clique_degrees(spark, sf):
    return clique_degrees(g4(spark, sf), 4)


@query(S.with_(S.G4, S.T3, S.K4) + "SELECT x AS s1, y AS s2, count(*) AS n FROM (SELECT a x, b y FROM k4 UNION ALL SELECT a, c FROM k4 UNION ALL SELECT a, d FROM k4 UNION ALL SELECT b, c FROM k4 UNION ALL SELECT b, d FROM k4 UNION ALL SELECT c, d FROM k4) GROUP BY 1, 2")
def pair_in_four_cliques(spark, sf):
    return clique_subset_counts(g4(spark, sf), 4, 2)


_CENSUS = """st AS (SELECT least(src, dst) AS x, greatest(src, dst) AS y, sum(CASE WHEN src < dst THEN 1 ELSE 2 END) AS s FROM arcs GROUP BY 1, 2),
tc AS (SELECT t.a, t.b, t.c, p.s AS ab, q.s AS bc, r.s AS ac FROM t3 t JOIN st p ON p.x = t.a AND p.y = t.b
  JOIN st q ON q.x = t.b AND q.y = t.c JOIN st r ON r.x = t.a AND r.y = t.c),
f(s, d) AS (VALUES (1, 1), (2, 2), (3, 1), (3, 2)),
ways AS (SELECT a, b, c, ab, bc, ac,
  sum(CASE WHEN (f1.d = 1 AND f2.d = 1 AND f3.d = 2) OR (f1.d = 2 AND f2.d = 2 AND f3.d = 1) THEN 1 ELSE 0 END) AS cyc, count(*) AS n
  FROM tc JOIN f f1 ON f1.s = ab JOIN f f2 ON f2.s = bc JOIN f f3 ON f3.s = ac GROUP BY a, b, c, ab, bc, ac),
census AS (SELECT a, b, c, CAST(ab + 4 * bc + 16 * ac AS INTEGER) AS code, CAST(1 AS BIGINT) AS n_any, CAST(cyc AS BIGINT) AS n_cyc, CAST(n - cyc AS BIGINT) AS n_ffl FROM ways)"""


@query(S.with_(S.G3_SYM, S.T3, _CENSUS) + "SELECT a, b, c, code, n_any, n_cyc, n_ffl FROM census")
def tri_census(spark, sf):
    return triangle_census(_kept(build.user_transition_graph(spark, sf)))


for _kind in ("any", "cyc", "ffl"):
    query(S.with_(S.G3_SYM, S.T3, _CENSUS, S.pair_weights("w", "census", "a b c", f"n_{_kind}")) + "SELECT u, v, weight FROM w", f"weights_{_kind}")(
        lambda s, d, k=_kind: motif_weights(_kept(build.user_transition_graph(s, d)), Motif.triangle(k))
    )


@query(S.with_(S.G4, S.T3, S.pair_weights("w", "t3", "a b c")) + "SELECT u, v, weight FROM w")
def weights_triangle(spark, sf):
    return motif_weights(g4(spark, sf), Motif.clique(3))


@query(S.with_(S.G4, S.T3, S.K4, S.pair_weights("w", "k4", "a b c d")) + "SELECT u, v, weight FROM w")
def weights_four_clique(spark, sf):
    return motif_weights(g4(spark, sf), Motif.clique(4))


@query(S.with_(S.G4, S.BOTH, S.T3, S.pair_weights("w", "t3", "a b c")) + "SELECT u, v, CAST(sum(x) AS BIGINT) AS weight FROM (SELECT u, v, 1 AS x FROM b UNION ALL SELECT u, v, 2 * weight FROM w) GROUP BY u, v")
def weights_mixture(spark, sf):
    return motif_weights(g4(spark, sf), Mixture(((Motif.edge(), 1), (Motif.clique(3), 2))))


@query(S.with_(S.G4, S.T3, S.pair_weights("w", "t3", "a b c")) + "SELECT u, CAST(sum(weight) AS BIGINT) AS wdeg, CAST(sum(weight) // 2 AS BIGINT) AS mdeg FROM w GROUP BY u")
def triangle_degrees(spark, sf):
    return motif_degrees(motif_weights(g4(spark, sf), Motif.clique(3)), 3)


@query(S.with_(S.G4, S.BOTH) + """SELECT least(x.v, y.v) AS v1, x.u AS v2, greatest(x.v, y.v) AS v3 FROM b x JOIN b y ON x.u = y.u AND x.v < y.v
  WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = x.v AND e.dst = y.v)""")
def open_wedges(spark, sf):
    b = g4(spark, sf).both_ways()
    w = b.select("u", F.col("v").alias("x")).join(b.select("u", F.col("v").alias("y")), "u").filter("x < y")
    e = g4(spark, sf).edges.toDF("x", "y")
    return w.join(e, ["x", "y"], "left_anti").select(F.col("x").alias("v1"), F.col("u").alias("v2"), F.col("y").alias("v3"))


@query(S.with_(S.G4, S.BOTH) + """SELECT list_sort([x.v, x.u, y.v])[1] AS v1, list_sort([x.v, x.u, y.v])[2] AS v2, list_sort([x.v, x.u, y.v])[3] AS v3, count(*) AS n
  FROM b x JOIN b y ON x.u = y.u AND x.v < y.v WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = x.v AND e.dst = y.v) GROUP BY 1, 2, 3""")
def induced_wedges(spark, sf):
    return match_pattern(g4(spark, sf), Motif.pattern(((0, 1), (1, 2)), induced=True, name="wedge"))


@query(S.with_(S.G4, S.T3, S.pair_weights("w", "t3", "a b c")) + "SELECT u, v, weight FROM w")
def frontier_weights(spark, sf):
    g = g4(spark, sf)
    return local_motif_weights(g, g.nodes, 3)


@query(
    S.with_(S.G4, f"ke AS (SELECT * FROM e WHERE {S.coin_sql('s', 'src', 'dst')} < 0.5)")
    + "SELECT 'edge' AS method, count(*) AS cliques_found, count(*) * 24.0 AS estimate FROM ke x JOIN ke y ON x.dst = y.src JOIN ke z ON z.src = x.src AND z.dst = y.dst"
)
def volume_estimate_edge(spark, sf):
    return estimate_clique_volume(g4(spark, sf), 3, "edge", 0.5)


@query(
    S.with_(S.G4, f"ke AS (SELECT * FROM e WHERE floor({S.coin_sql('s', 'src')} * 2) = floor({S.coin_sql('s', 'dst')} * 2))")
    + "SELECT 'color' AS method, count(*) AS cliques_found, count(*) * 12.0 AS estimate FROM ke x JOIN ke y ON x.dst = y.src JOIN ke z ON z.src = x.src AND z.dst = y.dst"
)
def volume_estimate_color(spark, sf):
    return estimate_clique_volume(g4(spark, sf), 3, "color", colors=2)


@query(
    S.with_(S.G4, S.BOTH, S.DEG, f"kw AS (SELECT p.u, p.v AS x, q.v AS y FROM b p JOIN b q ON p.u = q.u AND p.v < q.v WHERE {S.coin_sql('s', 'p.u', 'p.v', 'q.v')} < 0.5)")
    + """SELECT 'wedge' AS method, count(e.src) AS cliques_found, round((SELECT sum(deg * (deg - 1) / 2) FROM deg) * (count(e.src) / count(*)), 6) AS estimate
  FROM kw LEFT JOIN e ON e.src = kw.x AND e.dst = kw.y"""
)
def volume_estimate_wedge(spark, sf):
    return estimate_clique_volume(g4(spark, sf), 3, "wedge", 0.5).withColumn("estimate", F.round("estimate", 6))


# measures -------------------------------------------------------------------


def languages(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").select(F.col("lang").alias("seed"), F.col("doc_id").alias("node"))


_PHI = "CASE WHEN least(vol, total - vol) > 0 THEN cut / CAST(least(vol, total - vol) AS DOUBLE) END AS phi"


@query(
    S.with_(S.G4, S.BOTH, "tot AS (SELECT count(*) AS total FROM b)", "m AS (SELECT lang AS seed, doc_id AS node FROM documents)")
    + f"""SELECT seed, size, cut, vol, total, {_PHI} FROM (SELECT m.seed, count(DISTINCT m.node) AS size,
  CAST(sum(CASE WHEN b.v IS NOT NULL AND n.seed <> m.seed THEN 1 ELSE 0 END) AS BIGINT) AS cut, count(b.v) AS vol
  FROM m LEFT JOIN b ON b.u = m.node LEFT JOIN m n ON n.node = b.v GROUP BY m.seed) CROSS JOIN tot"""
)
def conductance_languages(spark, sf):
    return conductance(motif_weights(g4(spark, sf), Motif.edge()), languages(spark, sf))


@query(
    S.with_(S.G4, S.T3, S.instances("i3", "t3", "a b c"), "m AS (SELECT lang AS seed, doc_id AS node FROM documents)", "h AS (SELECT m.seed, i3.i, count(*) AS n FROM i3 JOIN m ON m.node = i3.node GROUP BY 1, 2)")
    + f"""SELECT seed, size, cut, vol, total, {_PHI} FROM (SELECT z.seed, z.size, CAST(coalesce(x.cut, 0) AS BIGINT) AS cut, CAST(coalesce(x.vol, 0) AS BIGINT) AS vol, (SELECT count(*) FROM i3) AS total
  FROM (SELECT seed, count(*) AS size FROM m GROUP BY seed) z
  LEFT JOIN (SELECT seed, sum(CASE WHEN n < 3 THEN 1 ELSE 0 END) AS cut, sum(n) AS vol FROM h GROUP BY seed) x ON x.seed = z.seed)"""
)
def triangle_conductance_languages(spark, sf):
    return motif_conductance(motif_instances(g4(spark, sf), Motif.clique(3)), languages(spark, sf))


@query(
    S.with_(
        S.G4, S.BOTH, S.T3, S.pair_weights("w", "t3", "a b c"),
        "mw AS (SELECT u, v, CAST(sum(x) AS BIGINT) AS weight FROM (SELECT u, v, 1 AS x FROM b UNION ALL SELECT u, v, 2 * weight FROM w) GROUP BY u, v)",
        "tot AS (SELECT CAST(sum(weight) AS BIGINT) AS total FROM mw)", "m AS (SELECT lang AS seed, doc_id AS node FROM documents)",
    )
    + f"""SELECT seed, size, cut, vol, total, {_PHI} FROM (SELECT m.seed, count(DISTINCT m.node) AS size,
  CAST(sum(CASE WHEN mw.v IS NOT NULL AND n.seed <> m.seed THEN mw.weight ELSE 0 END) AS BIGINT) AS cut, CAST(coalesce(sum(mw.weight), 0) AS BIGINT) AS vol
  FROM m LEFT JOIN mw ON mw.u = m.node LEFT JOIN m n ON n.node = mw.v GROUP BY m.seed) CROSS JOIN tot"""
)
def mixture_conductance_languages(spark, sf):
    return conductance(motif_weights(g4(spark, sf), Mixture(((Motif.edge(), 1), (Motif.clique(3), 2)))), languages(spark, sf))


_MDEG = "md AS (SELECT u AS node, CAST(sum(weight) // 2 AS BIGINT) AS mdeg FROM w GROUP BY u)"
ETA = 0.02


@query(
    S.with_(S.G4, S.T3, S.pair_weights("w", "t3", "a b c"), _MDEG, "lv AS (SELECT d.lang AS seed, CAST(sum(md.mdeg) AS BIGINT) AS target_vol FROM md JOIN documents d ON d.doc_id = md.node GROUP BY 1)")
    + f"SELECT seed, target_vol, 1 / CAST(10 * target_vol AS DOUBLE) AS eps_low, 1 / CAST(5 * target_vol AS DOUBLE) AS eps_high, CAST({1 - ETA!r} AS DOUBLE) AS walk_prob FROM lv"
)
def guarantee_parameters(spark, sf):
    """Tolerances and walk probability for each language as a target."""
    d = motif_degrees(motif_weights(g4(spark, sf), Motif.clique(3)), 3).select(F.col("u").alias("node"), "mdeg")
    vol = languages(spark, sf).join(d, "node").groupBy("seed").agg(F.sum("mdeg").alias("target_vol"))
    params = theory_params(F.col("target_vol"), ETA)
    return vol.select("seed", "target_vol", *(F.lit(v).alias(k) for k, v in params.items()))


@query(
    S.with_(
        S.G4, S.BOTH, S.DEG, S.T3, S.pair_weights("w", "t3", "a b c"), _MDEG, "t AS (SELECT doc_id AS node FROM documents WHERE lang = 'en')",
        "good AS (SELECT t.node FROM t JOIN deg ON deg.node = t.node WHERE deg.deg >= 3)",
    )
    + """SELECT target_vol, good_vol, 2 * good_vol >= target_vol AS is_core FROM
  (SELECT CAST(coalesce(sum(mdeg), 0) AS BIGINT) AS target_vol FROM md JOIN t ON t.node = md.node) CROSS JOIN (SELECT CAST(coalesce(sum(mdeg), 0) AS BIGINT) AS good_vol FROM md JOIN good ON good.node = md.node)"""
)
def seed_core_english(spark, sf):
    """Do the English nodes of degree 3 or more hold half of the motif volume of all English ones?"""
    g = g4(spark, sf)
    target = languages(spark, sf).filter("seed = 'en'").select("node")
    good = target.join(degrees(g).filter("deg >= 3"), "node", "left_semi")
    return seed_core(motif_weights(g, Motif.clique(3)), target, good, 3)


@query(f"SELECT x.seed, x.size, x.phi AS edge_phi, y.phi AS motif_phi, x.phi - y.phi AS gap FROM ({ORACLES['conductance_languages']}) x JOIN ({ORACLES['triangle_conductance_languages']}) y ON x.seed = y.seed")
def edge_against_triangle_phi(spark, sf):
    return compare_conductance(g4(spark, sf), Motif.clique(3), languages(spark, sf))


# push and sweep ----------------------------------------------------------------

EPS = 1e-6
_SEEDS = "seeds AS (SELECT node AS seed FROM (SELECT u AS node, sum(weight) AS d FROM w GROUP BY u) ORDER BY d DESC, node LIMIT 4)"
_RECURSIVE = "WITH RECURSIVE " + ",\n".join([S.G4, S.T3, S.pair_weights("w", "t3", "a b c"), _SEEDS, S.push_sql("w", "seeds", int(EPS * 10**12 + 1e-3))]) + "\n"
_ORDER = """ordered AS (SELECT p.seed, p.node, d.d AS wdeg, row_number() OVER (PARTITION BY p.seed ORDER BY round(CAST(p.p AS DOUBLE) / CAST(d.d AS DOUBLE) / 1e12, 18) DESC, p.node) AS rank
  FROM ppr p JOIN wd d ON d.u = p.node WHERE p.p > 0),
moves AS (SELECT o.seed, o.rank, sum(CASE WHEN q.rank IS NULL OR q.rank > o.rank THEN w.weight ELSE -w.weight END) AS d
  FROM ordered o JOIN w ON w.u = o.node LEFT JOIN ordered q ON q.seed = o.seed AND q.node = w.v GROUP BY 1, 2),
prof AS (SELECT o.seed, o.rank AS k, o.node, CAST(sum(m.d) OVER x AS BIGINT) AS cut, CAST(sum(o.wdeg) OVER x AS BIGINT) AS vol, (SELECT CAST(sum(weight) AS BIGINT) FROM w) AS total
  FROM ordered o JOIN moves m ON m.seed = o.seed AND m.rank = o.rank WINDOW x AS (PARTITION BY o.seed ORDER BY o.rank)),
profile AS (SELECT seed, k, node, cut, vol, CASE WHEN least(vol, total - vol) > 0 THEN cut / CAST(least(vol, total - vol) AS DOUBLE) END AS phi FROM prof)"""


def heavy_seeds(w: DataFrame, n: int = 4) -> DataFrame:
    """The ``n`` nodes of largest weighted degree."""
    return w.groupBy(F.col("u").alias("node")).agg(F.sum("weight").alias("d")).orderBy(F.desc("d"), "node").limit(n).select("node")


def _pushed(spark: SparkSession, sf: str, schedule: str = "auto") -> tuple[DataFrame, DataFrame]:
    w = materialize(motif_weights(g4(spark, sf), Motif.clique(3)), "weights")
    return w, approx_ppr(w, heavy_seeds(w), eps=EPS, schedule=schedule)


@query(_RECURSIVE + "SELECT seed, node, p, r FROM ppr")
def push_fixed_point(spark, sf):
    return _pushed(spark, sf)[1].select("seed", "node", "p", "r")


@query(_RECURSIVE + "SELECT seed, node, p, r FROM ppr")
def push_fetching(spark, sf):
    return _pushed(spark, sf, "fetch_push")[1].select("seed", "node", "p", "r")


@query(
    "WITH RECURSIVE " + ",\n".join([S.G4, "w AS (SELECT src AS u, dst AS v, CAST(1 AS BIGINT) AS weight FROM e UNION ALL SELECT dst, src, CAST(1 AS BIGINT) FROM e)", _SEEDS, S.push_sql("w", "seeds", int(1e-4 * 10**12 + 1e-3))])
    + "\nSELECT seed, node, p, r FROM ppr"
)
def push_edges(spark, sf):
    """The edge-based push: every edge is an instance."""
    w = materialize(motif_weights(g4(spark, sf), Motif.edge()), "weights")
    return approx_ppr(w, heavy_seeds(w), eps=1e-4).select("seed", "node", "p", "r")


@query()
def push_work(spark, sf):
    return push_stats(_pushed(spark, sf)[1])


@query()
def push_against_exact(spark, sf):
    w, ppr = _pushed(spark, sf)
    return check_approximation(exact_ppr(w, heavy_seeds(w)), ppr, w, EPS)


@query(_RECURSIVE.rstrip() + ",\n" + _ORDER + "\nSELECT seed, k, node, cut, vol, round(phi, 9) AS phi FROM profile")
def sweep_profile_triangle(spark, sf):
    w, ppr = _pushed(spark, sf)
    prof = sweep_profile(sweep_order(ppr, motif_degrees(w, 3), 1e12), w)
    return prof.withColumn("k", F.col("k").cast("long")).withColumn("phi", F.round("phi", 9))


@query(_RECURSIVE.rstrip() + ",\n" + _ORDER + "\nSELECT seed, k, node, CAST(cut // 2 AS BIGINT) AS cut, CAST(vol // 2 AS BIGINT) AS vol, round(phi, 9) AS phi FROM profile")
def sweep_profile_instances(spark, sf):
    w, ppr = _pushed(spark, sf)
    prof = sweep_profile_motif(sweep_order(ppr, motif_degrees(w, 3), 1e12), motif_instances(g4(spark, sf), Motif.clique(3)))
    return prof.withColumn("k", F.col("k").cast("long")).withColumn("phi", F.round("phi", 9))


_BEST = """marked AS (SELECT *, lag(coalesce(phi, 1e308)) OVER z AS before_, lead(coalesce(phi, 1e308)) OVER z AS after_ FROM profile WINDOW z AS (PARTITION BY seed ORDER BY k)),
first_ AS (SELECT seed, min(k) AS k FROM marked WHERE phi IS NOT NULL AND phi < coalesce(after_, 1e308) AND phi <= coalesce(before_, 1e308) GROUP BY seed)"""


@query(_RECURSIVE.rstrip() + ",\n" + _ORDER + ",\n" + _BEST + "\nSELECT p.seed, p.node, p.k AS rank FROM profile p JOIN first_ f ON f.seed = p.seed AND p.k <= f.k")
def cluster_triangle(spark, sf):
    """The flagship: weights, push, sweep, first local minimum."""
    w, ppr = _pushed(spark, sf)
    order = materialize(sweep_order(ppr, motif_degrees(w, 3), 1e12), "order")
    return prefix_members(order, best_prefix(sweep_profile(order, w))).withColumn("rank", F.col("rank").cast("long"))


@query()
def cluster_ladder(spark, sf):
    g = g4(spark, sf)
    weighted = Weighted.of(g, Motif.clique(3))
    return local_cluster(weighted, None, heavy_seeds(weighted.weights, 20))


@query()
def cluster_four_clique(spark, sf):
    g = g4(spark, sf)
    weighted = Weighted.of(g, Motif.clique(4))
    return local_cluster(weighted, None, heavy_seeds(weighted.weights, 4), eps=EPS)


# coefficients, ego scan -----------------------------------------------------------

_ORDERS = {2: ([S.T3], "deg", "t3", "a b c"), 3: ([S.T3, S.K4], None, "k4", "a b c d"), 4: ([S.T3, S.K4, S.K5], None, "k5", "a b c d f")}


def _local_sql(order: int) -> str:
    parts, _, high, cols = _ORDERS[order]
    low = {2: "SELECT node, deg AS n FROM deg", 3: "SELECT node, count(*) AS n FROM (SELECT unnest([a, b, c]) AS node FROM t3) GROUP BY node", 4: "SELECT node, count(*) AS n FROM (SELECT unnest([a, b, c, d]) AS node FROM k4) GROUP BY node"}[order]
    up = f"SELECT node, count(*) AS n FROM (SELECT unnest([{', '.join(cols.split())}]) AS node FROM {high}) GROUP BY node"
    return S.with_(S.G4, S.BOTH, S.DEG, *parts, f"lo AS ({low})", f"hi AS ({up})",
        f"loc AS (SELECT d.node, coalesce(lo.n, 0) AS cliques, coalesce(hi.n, 0) AS next_cliques, greatest(coalesce(lo.n, 0) * (d.deg - {order - 1}), 0) AS wedges FROM deg d LEFT JOIN lo ON lo.node = d.node LEFT JOIN hi ON hi.node = d.node)")


for _order in (2, 3, 4):
    query(_local_sql(_order) + f"SELECT node, cliques, next_cliques, wedges, CASE WHEN wedges > 0 THEN {_order} * next_cliques / CAST(wedges AS DOUBLE) END AS coef FROM loc", f"coef_local_{_order}")(
        lambda s, d, o=_order: local_clustering(g4(s, d), o)
    )
    query(
        _local_sql(_order) + f"SELECT {_order} AS \"order\", CAST(sum(next_cliques) // {_order + 1} AS BIGINT) AS cliques_next, CAST(sum(wedges) AS BIGINT) AS wedges, {_order} * sum(next_cliques) / CAST(sum(wedges) AS DOUBLE) AS coef FROM loc",
        f"coef_global_{_order}",
    )(lambda s, d, o=_order: clustering_coefficient(g4(s, d), o))


@query(_local_sql(2) + "SELECT node, wedges / CAST((SELECT sum(wedges) FROM loc) AS DOUBLE) AS share, 2 * next_cliques / CAST(wedges AS DOUBLE) AS coef FROM loc WHERE wedges > 0")
def wedge_shares(spark, sf):
    return wedge_distribution(g4(spark, sf), 2)


def _scan_sql(k: int) -> str:
    inst = {2: S.instances("mi", "e", "src dst"), 3: S.instances("mi", "t3", "a b c"), 4: S.instances("mi", "k4", "a b c d")}[k]
    need = {2: [], 3: [S.T3], 4: [S.T3, S.K4]}[k]
    return S.with_(S.G4.replace("held", "shared"), S.BOTH, S.NODES, S.EGO, *need, inst, S.ego_scan(k, "mi"))


for _k in (2, 3, 4):
    query(_scan_sql(_k) + "SELECT node, size, cut, vol, phi, bound_applies FROM scan", f"ego_phi_{_k}")(lambda s, d, k=_k: ego_conductance(g4(s, d), k))
    query(_scan_sql(_k) + f"SELECT {_k} AS k, node, size, phi FROM scan WHERE phi IS NOT NULL ORDER BY phi, size, node LIMIT 1", f"best_ego_{_k}")(
        lambda s, d, k=_k: best_ego(g4(s, d), k).select(F.lit(k).alias("k"), "node", "size", "phi")
    )

_MINIMA = "mins AS (SELECT s.node, s.phi, s.size FROM scan s WHERE s.phi IS NOT NULL AND NOT EXISTS (SELECT 1 FROM b JOIN scan t ON t.node = b.v WHERE b.u = s.node AND t.phi < s.phi))"


@query(_scan_sql(3).rstrip() + ",\n" + _MINIMA + "\nSELECT node, phi, size FROM mins")
def ego_minima(spark, sf):
    return ego_local_minima(g4(spark, sf), 3)


@query(_scan_sql(3).rstrip() + ",\n" + _MINIMA + "\nSELECT (SELECT count(*) FROM nodes) AS nodes, count(*) AS minima, count(*) / CAST((SELECT count(*) FROM nodes) AS DOUBLE) AS share FROM mins")
def share_of_minima(spark, sf):
    return minima_share(g4(spark, sf), 3)


@query(
    _local_sql(2).rstrip() + ",\n" + "c AS (SELECT 2 * sum(next_cliques) / CAST(sum(wedges) AS DOUBLE) AS coef FROM loc),\n" + ",\n".join([S.NODES, S.EGO, S.instances("mi", "e", "src dst"), S.ego_scan(2, "mi").replace("held", "touched")])
    + """
SELECT coef, (1 - coef) / (1 - coef + pow(coef / (1 + sqrt(1 - coef)), 2)) AS bound, least(2 * (1 - coef), 1.0) AS weak_bound, best_phi, bound_applies,
  (NOT bound_applies) OR best_phi <= (1 - coef) / (1 - coef + pow(coef / (1 + sqrt(1 - coef)), 2)) + 1e-12 AS holds
FROM c CROSS JOIN (SELECT min(phi) AS best_phi, bool_and(bound_applies) AS bound_applies FROM scan)"""
)
def ego_bound(spark, sf):
    return check_ego_bound(g4(spark, sf), 2)


@query(
    _scan_sql(3).rstrip() + ",\n" + S.K4 + ",\n" + S.DEG
    + """,
n3 AS (SELECT node, count(*) AS n FROM (SELECT unnest([a, b, c]) AS node FROM t3) GROUP BY node),
n4 AS (SELECT node, count(*) AS n FROM (SELECT unnest([a, b, c, d]) AS node FROM k4) GROUP BY node),
loc AS (SELECT CAST(sum(n3.n * (deg.deg - 2)) AS BIGINT) AS wedges, CAST(sum(3 * coalesce(n4.n, 0)) AS BIGINT) AS closed FROM n3 JOIN deg ON deg.node = n3.node LEFT JOIN n4 ON n4.node = n3.node),
cuts AS (SELECT CAST(sum(cut) AS BIGINT) AS cut_sum FROM scan)
SELECT cut_sum, wedges - closed AS open_wedges, wedges, cut_sum / CAST(wedges AS DOUBLE) AS expectation, cut_sum <= wedges - closed AS holds FROM cuts CROSS JOIN loc"""
)
def lemma_cut_sum(spark, sf):
    return check_lemmas(g4(spark, sf), 3)


@query(_scan_sql(3) + "SELECT node, size, phi, rank() OVER (ORDER BY phi) AS place, ntile(4) OVER (ORDER BY phi, node) AS quarter FROM scan WHERE phi IS NOT NULL")
def phi_rank(spark, sf):
    """Places of all neighbourhoods: a report of one row a node."""
    e = ego_conductance(g4(spark, sf), 3).filter("phi IS NOT NULL")
    return e.select("node", "size", "phi", F.rank().over(Window.orderBy("phi")).cast("long").alias("place"), F.ntile(4).over(Window.orderBy("phi", "node")).cast("long").alias("quarter"))


@query(_scan_sql(3) + "SELECT node, size, phi FROM scan WHERE phi IS NOT NULL ORDER BY phi, size DESC, node LIMIT 20")
def top_egos(spark, sf):
    return ego_conductance(g4(spark, sf), 3).filter("phi IS NOT NULL").orderBy("phi", F.desc("size"), "node").limit(20).select("node", "size", "phi")


@query(_scan_sql(3) + "SELECT size, min(phi) AS phi FROM scan WHERE phi IS NOT NULL GROUP BY size")
def ncp_ego(spark, sf):
    return community_profile(ego_conductance(g4(spark, sf), 3))


_POLY = f"{ERFC[-1]!r}::DOUBLE"
for _c in reversed(ERFC[:-1]):
    _POLY = f"({_c!r}::DOUBLE + t * {_POLY})"


@query()
def rank_test_minima(spark, sf):
    """Are clusters from minima better than those from the other nodes?"""
    g = g4(spark, sf)
    clusters = local_clusters_all(g, Motif.clique(3)).groupBy("seed").agg(F.first("phi").alias("phi"))
    minima = ego_local_minima(g, 3).select(F.col("node").alias("seed"), F.lit(True).alias("is_minimum"))
    return rank_test(clusters.join(minima, "seed", "left").fillna(False, ["is_minimum"]))


@query(
    _scan_sql(3).rstrip() + ",\n" + _MINIMA
    + """, s AS (SELECT phi, node IN (SELECT node FROM mins) AS g FROM scan WHERE phi IS NOT NULL),
bv AS (SELECT phi, sum(CASE WHEN g THEN 1 ELSE 0 END) AS x, sum(CASE WHEN g THEN 0 ELSE 1 END) AS y FROM s GROUP BY phi),
c AS (SELECT *, sum(y) OVER (ORDER BY phi) AS yu FROM bv)
SELECT CAST(sum(x) AS BIGINT) AS n_x, CAST(sum(y) AS BIGINT) AS n_y, round(sum(x * (yu - y) + x * y / 2.0), 4) AS u FROM c"""
)
def rank_test_ego(spark, sf):
    g = g4(spark, sf)
    scan = materialize(ego_conductance(g, 3), "scan")
    minima = ego_local_minima(g, 3, scan).select("node", F.lit(True).alias("is_minimum"))
    out = rank_test(scan.join(minima, "node", "left").fillna(False, ["is_minimum"]))
    return out.select("n_x", "n_y", F.round("u", 4).alias("u"))


@query(
    _scan_sql(3).rstrip() + ",\n" + _MINIMA
    + f""", s AS (SELECT phi, node IN (SELECT node FROM mins) AS g FROM scan WHERE phi IS NOT NULL),
bv AS (SELECT phi, sum(CASE WHEN g THEN 1 ELSE 0 END) AS x, sum(CASE WHEN g THEN 0 ELSE 1 END) AS y FROM s GROUP BY phi),
c AS (SELECT *, sum(y) OVER (ORDER BY phi) AS yu FROM bv),
u AS (SELECT CAST(sum(x) AS DOUBLE) AS nx, CAST(sum(y) AS DOUBLE) AS ny, CAST(sum(x * (yu - y) + x * y / 2.0) AS DOUBLE) AS u, CAST(sum((x + y) * (x + y) * (x + y) - (x + y)) AS DOUBLE) AS ties FROM c),
zs AS (SELECT (u - nx * ny / 2 + 0.5) / sqrt(nx * ny / 12 * ((nx + ny + 1) - ties / ((nx + ny) * (nx + ny - 1)))) AS z FROM u),
ts AS (SELECT z, -z / sqrt(2::DOUBLE) AS q, 1 / (1 + abs(z / sqrt(2::DOUBLE)) / 2) AS t FROM zs),
ys AS (SELECT z, q, t * exp(-q * q + {_POLY}) AS y FROM ts)
SELECT round(z, 6) AS z, round(log10(CASE WHEN q >= 0 THEN y ELSE 2 - y END / 2), 6) AS log_p FROM ys"""
)
def rank_test_ego_p(spark, sf):
    """The score and the probability of the test of neighbourhoods, by the normal approximation."""
    g = g4(spark, sf)
    scan = materialize(ego_conductance(g, 3), "scan")
    minima = ego_local_minima(g, 3, scan).select("node", F.lit(True).alias("is_minimum"))
    out = rank_test(scan.join(minima, "node", "left").fillna(False, ["is_minimum"]))
    return out.select(F.round("z", 6).alias("z"), F.round(log10_of(F.col("p")), 6).alias("log_p"))


@query(
    _scan_sql(3).rstrip() + ",\n" + _MINIMA
    + """, pa AS (SELECT size, min(phi) AS x FROM scan WHERE phi IS NOT NULL GROUP BY size), pb AS (SELECT size, min(phi) AS y FROM mins GROUP BY size)
SELECT count(*) AS sizes, round(avg(log10(y / x)), 9) AS mean_log_ratio, round(max(abs(log10(y / x))), 9) AS max_log_ratio FROM pa JOIN pb ON pa.size = pb.size WHERE x > 0 AND y > 0"""
)
def profile_gap_minima(spark, sf):
    """How far the profile of the minima lies from that of all neighbourhoods."""
    g = g4(spark, sf)
    scan = materialize(ego_conductance(g, 3), "scan")
    gap = profile_gap(community_profile(scan), community_profile(ego_local_minima(g, 3, scan)))
    return gap.select("sizes", F.round("mean_log_ratio", 9).alias("mean_log_ratio"), F.round("max_log_ratio", 9).alias("max_log_ratio"))


@query(
    _scan_sql(3).rstrip()
    + """, near AS (SELECT b.u AS node, min(t.phi) AS least FROM b JOIN scan t ON t.node = b.v WHERE t.phi IS NOT NULL GROUP BY 1)
SELECT s.node, s.phi, n.least, CASE WHEN n.least <> 0 THEN (s.phi - n.least) / n.least >= 0.05 ELSE false END AS gains FROM scan s JOIN near n ON n.node = s.node WHERE s.phi IS NOT NULL"""
)
def ego_gain_of_moving(spark, sf):
    """Nodes whose best neighbour's neighbourhood is at least 5 % better than their own."""
    g = g4(spark, sf)
    scan = materialize(ego_conductance(g, 3).filter("phi IS NOT NULL").select("node", "phi"), "scan")
    least = g.both_ways().join(scan.select(F.col("node").alias("v"), F.col("phi").alias("x")), "v").groupBy(F.col("u").alias("node")).agg(F.min("x").alias("least"))
    return scan.join(least, "node").withColumn("gains", F.coalesce(relative_gain(F.col("least"), F.col("phi")), F.lit(False)))


# accuracy -----------------------------------------------------------------------


def order_communities(spark: SparkSession, sf: str) -> DataFrame:
    """Orders of ten different parts or more as communities of parts."""
    m = table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("community"), F.col("l_partkey").alias("node")).distinct()
    return m


@query(
    """WITH m AS (SELECT DISTINCT l_orderkey AS community, l_partkey AS node FROM lineitem)
SELECT community, count(*) AS size FROM m GROUP BY community HAVING count(*) BETWEEN 10 AND 200 ORDER BY md5('c|' || CAST(community AS VARCHAR)), community LIMIT 100"""
)
def community_pick(spark, sf):
    return select_communities(order_communities(spark, sf))


_SETS = """c AS (SELECT node AS seed, member AS node FROM ego), t AS (SELECT lang AS community, doc_id AS node FROM documents),
ns AS (SELECT seed, count(*) AS ns FROM c GROUP BY seed), nt AS (SELECT community, count(*) AS nt FROM t GROUP BY community),
o AS (SELECT c.seed, t.community, count(*) AS overlap FROM c JOIN t ON t.node = c.node GROUP BY 1, 2),
sc AS (SELECT o.seed, o.community, overlap, overlap / CAST(ns AS DOUBLE) AS precision, overlap / CAST(nt AS DOUBLE) AS recall, 2 * overlap / CAST(ns + nt AS DOUBLE) AS f1
  FROM o JOIN ns ON ns.seed = o.seed JOIN nt ON nt.community = o.community JOIN t ON t.community = o.community AND t.node = o.seed)"""


def _ego_sets(g: Graph) -> DataFrame:
    return ego_members(g).toDF("seed", "node")


def _language_truth(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").select(F.col("lang").alias("community"), F.col("doc_id").alias("node"))


@query(S.with_(S.G4, S.BOTH, S.NODES, S.EGO, _SETS) + "SELECT seed, community, overlap, precision, recall, f1 FROM sc")
def neighborhood_scores(spark, sf):
    return set_scores(_ego_sets(g4(spark, sf)), _language_truth(spark, sf))


@query(
    S.with_(S.G4, S.BOTH, S.NODES, S.EGO, _SETS, "r AS (SELECT *, row_number() OVER (PARTITION BY community ORDER BY f1 DESC, seed) AS k FROM sc)")
    + "SELECT count(*) AS communities, round(avg(coalesce(f1, 0)), 9) AS f1, round(avg(coalesce(precision, 0)), 9) AS precision, round(avg(coalesce(recall, 0)), 9) AS recall FROM nt LEFT JOIN (SELECT * FROM r WHERE k = 1) q ON q.community = nt.community"
)
def neighborhood_mean_best_f1(spark, sf):
    out = mean_best_f1(_ego_sets(g4(spark, sf)), _language_truth(spark, sf))
    return out.select("communities", *(F.round(c, 9).alias(c) for c in ("f1", "precision", "recall")))


# experiments --------------------------------------------------------------------


def _recovery(g: Graph, motifs: dict[str, Motif], truth: DataFrame, **options) -> DataFrame:
    out = None
    for name, weighted in Weighted.of_each(g, motifs):
        seeds = truth.select("node").distinct()
        clusters = materialize(local_cluster(weighted, None, seeds, **options), "clusters")
        row = mean_best_f1(clusters, truth).select(F.lit(name).alias("method"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def planted_recovery_at(spark: SparkSession, sf: str, levels: tuple[float, ...], instances: int = 1) -> DataFrame:
    """(mu, instance, method, f1, ...): edge against triangle on planted partitions."""
    members = materialize(ten_nations(spark, sf), "members")
    k = max(2, members.select("community").distinct().count())
    out = None
    for mu in levels:
        for i in range(instances):
            g = _kept(planted_partition(members, 0.5, mixing_to_q(mu, 0.5, k), f"w1-{mu}-{i}"))
            rows = _recovery(g, {"edge": Motif.edge(), "triangle": Motif.clique(3)}, members)
            rows = rows.select(F.lit(mu).alias("mu"), F.lit(i).alias("instance"), "*")
            out = rows if out is None else out.unionByName(rows)
    return out


@query()
def planted_recovery(spark, sf):
    return planted_recovery_at(spark, sf, (0.1, 0.5))


@query()
def overlap_recovery(spark, sf):
    nodes = table(spark, sf, "customer").select(F.col("c_custkey").alias("node")).orderBy("node").limit(1000)  # the model has 1000 nodes
    members = materialize(overlapping_members(nodes, "w2"), "members")
    out = None
    for mu in (0.1, 0.4, 0.6):
        g = _kept(overlapping_benchmark(members, 20.0, mu, f"w2-{mu}"))
        rows = _recovery(g, {"edge": Motif.edge(), "triangle": Motif.clique(3)}, members, eps="ladder:2,3").select(F.lit(mu).alias("mu"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def directed_recovery(spark, sf):
    """Edge against the three directed triangles on a directed planted partition."""
    members = materialize(nation_members(table(spark, sf, "customer")), "members")
    g = _kept(planted_partition(members, 0.3, 0.0125, "d1", directed=True))
    return _recovery(g, {"edge": Motif.edge(), **{k: Motif.triangle(k) for k in ("any", "cyc", "ffl")}}, members, eps="ladder:2,3")


@query()
def coorder_recovery(spark, sf):
    """Orders as communities of the co-order graph, edge against triangle."""
    truth = order_communities(spark, sf)
    truth = materialize(truth.join(select_communities(truth), "community", "left_semi"), "truth")
    g = _kept(build.part_coorder_graph(spark, sf))
    return _recovery(g, {"edge": Motif.edge(), "triangle": Motif.clique(3)}, truth, eps="ladder:2,3")


@query()
def size_phi_classes(spark, sf):
    """Sizes and conductances of clusters from every node, by motif."""
    g = _kept(build.user_transition_graph(spark, sf))
    out = None
    for name, weighted in Weighted.of_each(g, {"edge": Motif.edge(), **{k: Motif.triangle(k) for k in ("any", "cyc", "ffl")}}):
        sets = local_clusters_all(weighted, None, "all").groupBy("seed").agg(F.first("size").alias("size"), F.first("phi").alias("phi"))
        rows = size_phi_distribution(sets).select(F.lit(name).alias("motif"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def spectral_against_ego(spark, sf):
    """Best neighbourhood beside the spectral sweep for cliques of 2, 3 and 4 nodes; ``same_set`` marks equal sets."""
    g = g4(spark, sf)
    out = None
    for k in (2, 3, 4):
        s, ranks = spectral_sweep(motif_weights(g, Motif.clique(k)))
        best = materialize(best_ego(g, k), "best_ego")
        row = best.select(F.lit(k).alias("k"), F.col("size").alias("ego_size"), F.col("phi").alias("ego_phi"), F.col("node").alias("ego_node"))
        row = row.crossJoin(s.select(F.col("size").alias("spectral_size"), F.col("phi").alias("spectral_phi"), F.col("k").alias("cut_at")))  # one row each
        ego = ego_members(g).toDF("seed", "node").join(best.select(F.col("node").alias("seed")), "seed", "left_semi").select("node", F.lit(True).alias("mine"))
        sides = ranks.crossJoin(s.select(F.col("k").alias("cut_at"))).join(ego, "node", "full")
        side = F.col("k") <= F.col("cut_at")
        held = F.coalesce("mine", F.lit(False))
        equal = sides.agg((F.coalesce(F.min(side == held), F.lit(False)) & (F.count("*") == F.count("k"))).alias("one"), (F.coalesce(F.min(side != held), F.lit(False)) & (F.count("*") == F.count("k"))).alias("other"))
        row = row.crossJoin(equal).withColumn("same_set", F.col("one") | F.col("other")).drop("one", "other", "cut_at")
        out = row if out is None else out.unionByName(row)
    return out


@query(name="ncp_seeds")
def ncp_seeds(spark, sf):
    """Profiles from all seeds, from minima only, and from neighbourhoods."""
    g = g4(spark, sf)
    sets = materialize(local_clusters_all(g, Motif.clique(3)).groupBy("seed").agg(F.first("size").alias("size"), F.first("phi").alias("phi")), "sets")
    scan = materialize(ego_conductance(g, 3), "scan")
    minima = ego_local_minima(g, 3, scan).select(F.col("node").alias("seed"))
    named = {"all": sets, "minima": sets.join(minima, "seed", "left_semi"), "ego": scan}
    out = None
    for name, s in named.items():
        rows = community_profile(s.select("size", "phi")).select(F.lit(name).alias("method"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def best_sets_by_language(spark, sf):
    g = g4(spark, sf)
    clusters = materialize(local_clusters_all(g, Motif.clique(3)), "clusters")
    return best_per_community(clusters, _language_truth(spark, sf))


# operators around the methods ------------------------------------------------------


@query(
    """WITH d AS (SELECT l_orderkey, l_partkey FROM lineitem JOIN orders ON o_orderkey = l_orderkey WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND l_quantity BETWEEN 10 AND 40)
SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM d a JOIN d b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey"""
)
def edges_after_date(spark, sf):
    orders = table(spark, sf, "orders").filter("o_orderdate >= TIMESTAMP '1996-01-01'").select(F.col("o_orderkey").alias("l_orderkey"))
    lines = table(spark, sf, "lineitem").filter("l_quantity BETWEEN 10 AND 40").join(orders, "l_orderkey", "left_semi")
    return Graph.from_edges(build.shared_key_pairs(lines, "l_orderkey", "l_partkey")).edges


@query("SELECT p_partkey AS node FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_partkey IS NOT NULL)")
def isolated_parts(spark, sf):
    return table(spark, sf, "part").select(F.col("p_partkey").alias("node")).join(table(spark, sf, "lineitem").select(F.col("l_partkey").alias("node")), "node", "left_anti")


@query(
    """SELECT least(a.user_id, b.user_id) AS src, greatest(a.user_id, b.user_id) AS dst, count(*) AS n FROM events a JOIN events b
  ON a.event_type = b.event_type AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 SECOND AND a.event_id <> b.event_id AND a.user_id <> b.user_id GROUP BY 1, 2"""
)
def contact_edges(spark, sf):
    """Events of one type within a minute of each other: time bins of a minute, then the exact condition."""
    e = table(spark, sf, "events").select("event_id", "user_id", "event_type", "ts", F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 60).alias("bin"))
    a = e.withColumn("bin", F.explode(F.array("bin", F.col("bin") + 1)))
    a = a.select("event_type", "bin", F.col("event_id").alias("i"), F.col("user_id").alias("x"), F.col("ts").alias("t"))
    hit = a.join(e, ["event_type", "bin"]).filter("ts >= t AND ts <= t + INTERVAL 60 SECOND AND event_id != i AND user_id != x")
    return hit.groupBy(F.least("x", "user_id").alias("src"), F.greatest("x", "user_id").alias("dst")).agg(F.count("*").alias("n"))


@query(
    """SELECT event_id, user_id, last_id FROM (SELECT event_id, user_id, event_type,
  max(CASE WHEN event_type = 'purchase' THEN ts END) OVER w AS at_, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER w AS last_id FROM events
  WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) WHERE event_type = 'error'"""
)
def asof_events(spark, sf):
    """The last purchase of the user before each error."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = table(spark, sf, "events").withColumn("last_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), True).over(w))
    return e.filter("event_type = 'error'").select("event_id", "user_id", "last_id")


@query("SELECT a.s AS src, b.s AS dst, count(*) AS n FROM (SELECT DISTINCT l_orderkey AS k, l_suppkey AS s FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey AS k, l_suppkey AS s FROM lineitem) b ON a.k = b.k AND a.s < b.s GROUP BY 1, 2")
def pair_weights(spark, sf):
    return build.shared_key_pairs(table(spark, sf, "lineitem"), "l_orderkey", "l_suppkey")


@query(S.with_(S.G3) + "SELECT src AS node, count(DISTINCT dst) AS out_neighbors FROM arcs GROUP BY src")
def distinct_neighbors(spark, sf):
    return build.user_transition_graph(spark, sf).edges.groupBy(F.col("src").alias("node")).agg(F.count_distinct("dst").alias("out_neighbors"))


_NATIONS = "FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"


def _customers(spark: SparkSession, sf: str) -> DataFrame:
    c = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("n_nationkey") == F.col("c_nationkey"))
    return c.join(table(spark, sf, "region"), F.col("r_regionkey") == F.col("n_regionkey"))


for _mode, _group in (("rollup", "ROLLUP (r_name, n_name)"), ("cube", "CUBE (r_name, n_name)"), ("sets", "GROUPING SETS ((r_name), (c_mktsegment), ())")):
    _cols = "r_name, c_mktsegment" if _mode == "sets" else "r_name, n_name"
    query(f"SELECT {_cols}, count(*) AS n {_NATIONS} GROUP BY {_group}", f"members_{_mode}")(
        lambda s, d, m=_mode: (
            getattr(_customers(s, d), m)("r_name", "n_name") if m != "sets" else _customers(s, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment")
        ).agg(F.count("*").alias("n"))
    )


@query(S.with_(S.G4, S.BOTH, S.DEG) + "SELECT quantile_cont(deg, 0.25) AS q25, quantile_cont(deg, 0.5) AS q50, quantile_cont(deg, 0.9) AS q90 FROM deg")
def degree_quantiles(spark, sf):
    return degrees(g4(spark, sf)).agg(*(F.percentile("deg", q).alias(f"q{int(q * 100)}") for q in (0.25, 0.5, 0.9)))


_TWO = "hub AS (SELECT node FROM deg ORDER BY deg DESC, node LIMIT 2), s1 AS (SELECT member FROM ego WHERE node = (SELECT min(node) FROM hub)), s2 AS (SELECT member FROM ego WHERE node = (SELECT max(node) FROM hub))"


def _two_sets(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    g = g4(spark, sf)
    hubs = degrees(g).orderBy(F.desc("deg"), "node").limit(2).agg(F.min("node").alias("a"), F.max("node").alias("b"))
    e = ego_members(g).join(F.broadcast(hubs), F.col("center").isin(F.col("a"), F.col("b")))
    return e.filter("center = a").select("member"), e.filter("center = b").select("member")


for _op, _sql_op in (("intersect", "INTERSECT"), ("except", "EXCEPT")):
    query(S.with_(S.G4, S.BOTH, S.NODES, S.DEG, S.EGO, _TWO) + f"SELECT member FROM s1 {_sql_op} SELECT member FROM s2", f"cluster_{_op}")(
        lambda s, d, o=_op: (lambda x, y: x.intersect(y) if o == "intersect" else x.subtract(y))(*_two_sets(s, d))
    )


@query(S.with_("d AS (SELECT date_trunc('day', ts) AS day, event_type, user_id FROM events)") + "SELECT day, event_type, count(*) AS n, count(DISTINCT user_id) AS users FROM d GROUP BY 1, 2")
def daily_edges(spark, sf):
    e = table(spark, sf, "events")
    return e.groupBy(F.date_trunc("day", "ts").alias("day"), "event_type").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@query(S.with_(S.G4, S.BOTH) + "SELECT e.src, e.dst, count(x.v) AS common FROM e LEFT JOIN (SELECT p.u AS a, q.u AS b, p.v FROM b p JOIN b q ON p.v = q.v) x ON x.a = e.src AND x.b = e.dst GROUP BY 1, 2")
def common_neighbors(spark, sf):
    g = g4(spark, sf)
    lists = g.both_ways().groupBy("u").agg(F.collect_set("v").alias("out"))
    e = g.edges.join(lists.toDF("src", "o1"), "src").join(lists.toDF("dst", "o2"), "dst")
    return e.select("src", "dst", F.size(F.array_intersect("o1", "o2")).cast("long").alias("common"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def edges_by_prop(spark, sf):
    e = table(spark, sf, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return e.groupBy("k").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@query("SELECT to_timestamp(3600 * floor(epoch(ts) / 3600)) AT TIME ZONE 'UTC' AS start, to_timestamp(3600 * floor(epoch(ts) / 3600) + 3600) AT TIME ZONE 'UTC' AS stop, event_type, count(*) AS n, count(DISTINCT user_id) AS users FROM events GROUP BY 1, 2, 3")
def win_tumbling(spark, sf):
    return windowed_contacts(table(spark, sf, "events"), "1 hour")


@query(
    """SELECT to_timestamp(1800 * (floor(epoch(ts) / 1800) - k)) AT TIME ZONE 'UTC' AS start, to_timestamp(1800 * (floor(epoch(ts) / 1800) - k) + 3600) AT TIME ZONE 'UTC' AS stop,
  event_type, count(*) AS n, count(DISTINCT user_id) AS users FROM events CROSS JOIN (VALUES (0), (1)) v(k) GROUP BY 1, 2, 3"""
)
def win_sliding(spark, sf):
    return windowed_contacts(table(spark, sf, "events"), "1 hour", "30 minutes")


@query(
    """WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 10 MINUTE THEN 1 ELSE 0 END AS new_ FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(new_) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 10 MINUTE AS stop, count(*) AS n FROM s GROUP BY user_id, k"""
)
def win_session(spark, sf):
    e = table(spark, sf, "events").groupBy(F.session_window("ts", "10 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return e.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


@query(S.with_(S.G4, S.T3, S.pair_weights("w", "t3", "a b c")) + "SELECT u AS node, count(*) AS partners, CAST(max(weight) AS BIGINT) AS strongest FROM w GROUP BY u")
def sql_surface(spark, sf):
    """The weighted graph as a temporary view, asked in SQL."""
    motif_weights(g4(spark, sf), Motif.clique(3)).createOrReplaceTempView("motif_weights")
    return spark.sql("SELECT u AS node, count(*) AS partners, max(weight) AS strongest FROM motif_weights GROUP BY u")
