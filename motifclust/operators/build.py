"""Graphs from tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .graph import Graph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_key_pairs(rows: DataFrame, key: str, item: str, max_df: int | None = None) -> DataFrame:
    """(src, dst, n): pairs of items that share keys, and how many; keys of more than ``max_df`` items are no evidence."""
    once = rows.select(F.col(key).alias("k"), F.col(item).cast("long").alias("i")).filter("k IS NOT NULL AND i IS NOT NULL")
    if max_df is None:  # rows meet by key anyway: dealt by it once, they need not travel again to become distinct
        once = once.repartition("k").distinct()
        a, b = once.withColumnRenamed("i", "src"), once.withColumnRenamed("i", "dst")
        return a.join(b, "k").filter("src < dst").groupBy("src", "dst").agg(F.count("*").alias("n"))
    once = once.distinct()
    size = once.groupBy("k").agg(F.count("*").alias("df")).filter(F.col("df").between(2, max_df))
    once = once.join(size, "k", "left_semi")
    a, b = once.withColumnRenamed("i", "src"), once.withColumnRenamed("i", "dst")
    return a.join(b, "k").filter("src < dst").groupBy("src", "dst").agg(F.count("*").alias("n"))


def part_coorder_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts of one order."""
    lines = table(spark, sf_dir, "lineitem")
    # the pairs are distinct and without loops, and every end is a part of some line
    parts = lines.select(F.col("l_partkey").cast("long").alias("node")).filter("node IS NOT NULL").distinct()
    return Graph(shared_key_pairs(lines, "l_orderkey", "l_partkey").select("src", "dst"), parts)


def supplier_coorder_graph(spark: SparkSession, sf_dir: str, min_orders: int = 22) -> Graph:
    """Suppliers that share ``min_orders`` orders or more."""
    lines = table(spark, sf_dir, "lineitem")
    return Graph.from_edges(shared_key_pairs(lines, "l_orderkey", "l_suppkey").filter(F.col("n") >= min_orders), nodes=lines.select("l_suppkey"))


def user_transition_graph(spark: SparkSession, sf_dir: str, min_count: int = 1, span: int = 3600) -> Graph:
    """Arcs from a user to the next user of the same event type.

    A type is cut into spans of time; the last event of a span is followed by the first
    of the next span that has one, a table of one row for each type and span.
    """
    events = table(spark, sf_dir, "events").withColumn("span", F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / span))
    inside = Window.partitionBy("event_type", "span").orderBy("ts", "event_id")
    steps = events.select("event_type", "span", F.col("user_id").alias("src"), F.lead("user_id").over(inside).alias("dst"), F.lead("event_id").over(inside).isNull().alias("last"))
    firsts = events.groupBy("event_type", "span").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("f"))
    after = firsts.select("event_type", "span", F.lead("f.user_id").over(Window.partitionBy("event_type").orderBy("span")).alias("next"))
    ends = steps.filter("last").join(after, ["event_type", "span"]).select("src", F.col("next").alias("dst"))
    steps = steps.filter("NOT last").select("src", "dst").union(ends)
    arcs = steps.filter("dst IS NOT NULL AND src != dst").groupBy("src", "dst").agg(F.count("*").alias("n")).filter(F.col("n") >= min_count)
    return Graph.from_edges(arcs, directed=True)


def document_shared_line_graph(spark: SparkSession, sf_dir: str, min_len: int = 20, max_df: int = 50) -> Graph:
    """Documents that share a trimmed line."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line"))
    return Graph.from_edges(shared_key_pairs(lines.filter(F.length("line") >= min_len), "line", "doc_id", max_df))


def embedding_knn_graph(spark: SparkSession, sf_dir: str, k: int = 10, block_rows: int = 4096) -> Graph:
    """Arcs from each vector to its ``k`` nearest by cosine, ties by id; the vectors are scanned in blocks."""
    import numpy as np
    import pandas as pd

    vectors = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").filter("vec_id IS NOT NULL AND embedding IS NOT NULL")
    n = vectors.count()
    blocks = max(1, -(-n // block_rows))
    numbered = vectors.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    left = numbered.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("pair", F.struct("b", "other"))
    right = numbered.withColumn("mine", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("pair", F.struct(F.col("mine").cast("long").alias("b"), F.col("b").cast("int").alias("other")))

    def nearest(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if a.empty or b.empty:
            return pd.DataFrame({"src": [], "dst": [], "sim": []})
        unit = lambda d: (x := np.stack(d["embedding"].to_numpy()).astype(float)) / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
        b = b.sort_values("vec_id")
        sim = np.round(unit(a) @ unit(b).T, 12)
        ids, mine = b["vec_id"].to_numpy(), a["vec_id"].to_numpy()
        sim[mine[:, None] == ids] = -2
        top = np.argsort(-sim, axis=1, kind="stable")[:, :k]
        out = pd.DataFrame({"src": np.repeat(mine, top.shape[1]), "dst": ids[top].ravel(), "sim": np.take_along_axis(sim, top, 1).ravel()})
        return out[out["sim"] > -2]

    found = left.groupBy("pair").cogroup(right.groupBy("pair")).applyInPandas(nearest, "src long, dst long, sim double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))
    return Graph.from_edges(found.withColumn("r", rank).filter(F.col("r") <= k), directed=True, nodes=vectors.select("vec_id"))


def page_shared_anchor_graph(spark: SparkSession, sf_dir: str, max_df: int = 45) -> Graph:
    """Pages that share a link target."""
    links = table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return Graph.from_edges(shared_key_pairs(links, "href", "page_id", max_df))
