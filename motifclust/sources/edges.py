"""Edge lists from files and databases, and where results go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import Graph


def read_edges(spark: SparkSession, path: str, fmt: str = "text", src: str = "src", dst: str = "dst", directed: bool = False, **options) -> Graph:
    """A graph from ``text`` (two ids a line, white space or commas between, # comments), csv, json, parquet, orc or a table."""
    if fmt == "text":
        line = F.trim("value")
        rows = spark.read.text(path).filter((line != "") & ~line.rlike("^[#%]")).select(F.split(line, "[,\\s]+").alias("x"))
        # what is not a number becomes null, and pairs with a null end are no edges
        pairs = rows.select(F.expr("try_cast(get(x, 0) as bigint)").alias("src"), F.expr("try_cast(get(x, 1) as bigint)").alias("dst"))
        return Graph.from_edges(pairs, directed=directed)
    if fmt == "table":
        return Graph.from_edges(spark.table(path), src, dst, directed)
    reader = spark.read.format(fmt)
    if fmt == "csv":
        reader = reader.schema(f"{src} string, {dst} string")
    df = reader.options(**options).load(path)
    return Graph.from_edges(df.select(F.expr(f"try_cast({src} as bigint)").alias("src"), F.expr(f"try_cast({dst} as bigint)").alias("dst")), directed=directed)


def read_edges_jdbc(spark: SparkSession, url: str, table: str, column: str, lower: int, upper: int, partitions: int, **properties) -> DataFrame:
    """A partitioned read of an edge table over JDBC."""
    return spark.read.jdbc(url, table, column=column, lowerBound=lower, upperBound=upper, numPartitions=partitions, properties=properties)


def dictionary(df: DataFrame, src: str, dst: str) -> tuple[DataFrame, DataFrame]:
    """((src, dst) as longs, (node, name)) for an edge list of names; ids are hashes, checked to be distinct."""
    names = df.select(F.explode(F.array(F.col(src).cast("string"), F.col(dst).cast("string"))).alias("name")).filter("name IS NOT NULL").distinct()
    coded = names.select(F.xxhash64("name").alias("node"), "name")
    clash = coded.groupBy("node").agg(F.count("*").alias("n")).filter("n > 1")
    if not clash.isEmpty():
        raise ValueError("two names share a hash; encode them yourself")
    return df.select(F.xxhash64(F.col(src).cast("string")).alias("src"), F.xxhash64(F.col(dst).cast("string")).alias("dst")).filter(F.col(src).isNotNull() & F.col(dst).isNotNull()), coded


def write_clusters(clusters: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = ()) -> None:
    writer = clusters.write.mode("overwrite").format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)
