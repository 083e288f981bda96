"""Sources, streams, functions and the driver's contract."""

import importlib

from pyspark.sql import functions as F

from motifclust.functions.udfs import register
from motifclust.operators.graph import Graph
from motifclust.operators.motifs import Motif
from motifclust.operators.weights import load_weights, motif_weights, save_weights
from motifclust.scratch import materialize
from motifclust.sources.edges import dictionary, read_edges, write_clusters
from motifclust.streaming.incremental import StreamingMotifWeights, last_users


def test_text_edge_list(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# a comment\n1 2\n2,3\nx y\n\n3\t3\n")
    g = read_edges(spark, str(tmp_path / "e.txt"))
    assert sorted(map(tuple, g.edges.collect())) == [(1, 2), (2, 3)]
    write_clusters(g.edges, str(tmp_path / "out"), "json")
    assert read_edges(spark, str(tmp_path / "out"), "json").edges.count() == 2


def test_names_are_encoded(spark):
    edges, names = dictionary(spark.createDataFrame([("a", "b"), ("b", None)], "x string, y string"), "x", "y")
    assert edges.count() == 1 and names.count() == 2


def test_bucketed_weights_need_no_shuffle(spark):
    g = Graph.from_edges(spark.createDataFrame([(1, 2), (2, 3), (1, 3)], "src long, dst long"))
    save_weights(motif_weights(g, Motif.clique(3)), "weights_for_test", 4)
    plan = load_weights(spark, "weights_for_test").groupBy("u").agg(F.sum("weight"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    assert load_weights(spark, "weights_for_test").count() == 6
    spark.sql("DROP TABLE weights_for_test")


def test_stream_of_edges_equals_batch(spark, tmp_path):
    rows = [(i % 7, (i * 3 + 1) % 11 + 7 * (i % 2)) for i in range(40)] + [(1, 2), (2, 4), (1, 4)]
    df = spark.createDataFrame(rows, "src long, dst long")
    df.repartition(4).write.parquet(str(tmp_path / "in"))
    sink = StreamingMotifWeights(spark)
    stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = stream.writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    batch = motif_weights(Graph.from_edges(df), Motif.clique(3)).filter("u < v")
    assert sorted(map(tuple, sink.weights.collect())) == sorted(map(tuple, batch.collect()))


def test_stateful_arcs(spark, tmp_path):
    df = spark.createDataFrame([(k, f"2024-01-01 00:00:{k:02d}", k % 3, "a") for k in range(10)], "event_id long, ts string, user_id long, event_type string")
    df.coalesce(1).write.json(str(tmp_path / "ev"))
    stream = spark.readStream.schema(df.schema).json(str(tmp_path / "ev"))
    q = last_users(stream).writeStream.format("memory").queryName("arcs_test").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("arcs_test").count() == 9


def test_functions_in_sql(spark):
    register(spark)
    assert spark.sql("SELECT phi_of(2, 4, 20) AS x").first()["x"] == 0.5
    edges = [(a, b, 1) for a in range(4) for b in range(4) if a != b] + [(a, b, 1) for a in range(4, 8) for b in range(4, 8) if a != b] + [(3, 4, 1), (4, 3, 1)]
    spark.createDataFrame([(edges,)], "edges array<struct<u:bigint,v:bigint,w:bigint>>").createOrReplaceTempView("one_graph")
    got = spark.sql("SELECT c.node FROM one_graph, LATERAL local_cluster_of(0, edges, 0.98D, 0.0001D) c").collect()
    assert sorted(r["node"] for r in got) == [0, 1, 2, 3]


def test_materialized_tables_lie_in_the_shared_folder(spark):
    df = materialize(spark.range(3), "t")
    assert all(spark.conf.get("spark.checkpoint.dir") in f for f in df.inputFiles())


def test_entry_imports_and_registers():
    entry = importlib.import_module("__spark_entry__")
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_plans_of_hot_queries_stay_in_the_jvm(spark):
    g = Graph.from_edges(spark.createDataFrame([(1, 2), (2, 3), (1, 3)], "src long, dst long"))
    plan = motif_weights(g, Motif.clique(3))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan
