"""Arcs from an event stream, and triangle weights kept up to date batch by batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators.graph import Graph
from ..scratch import materialize


def windowed_contacts(events: DataFrame, width: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """(start, stop, event_type, n, users) by tumbling or sliding windows; works on streams and tables."""
    e = events.withWatermark("ts", late) if late else events
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    users = F.approx_count_distinct("user_id") if events.isStreaming else F.count_distinct("user_id")
    return e.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), users.alias("users")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "event_type", "n", "users")


def deduplicated(events: DataFrame, late: str) -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


class StreamingMotifWeights:
    """``foreachBatch`` sink: new edges meet the stored graph, and every new triangle is counted once.

    ``edges`` and ``weights`` (u < v, weight) are written to the shared folder after each
    batch; a batch that is replayed under the same id changes nothing.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.edges = spark.createDataFrame([], "src long, dst long")
        self.weights = spark.createDataFrame([], "u long, v long, weight long")
        self.last = -1

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.last:
            return
        new = Graph.from_edges(batch).edges.join(self.edges, ["src", "dst"], "left_anti")
        new = materialize(new.withColumn("i", F.xxhash64("src", "dst")).withColumn("fresh", F.lit(1)), "fresh")
        every = self.edges.select("src", "dst", F.lit(None).cast("long").alias("i"), F.lit(0).alias("fresh")).unionByName(new)
        both = every.select("src", "dst", "i", "fresh").union(every.select("dst", "src", "i", "fresh")).toDF("u", "v", "i", "fresh")
        # a triangle with several new edges is taken at the one that comes first in (hash, ends) order
        order = lambda i, a, b: F.struct(i, F.least(a, b), F.greatest(a, b))
        x = both.select("u", F.col("v").alias("w"), F.col("i").alias("ix"), F.col("fresh").alias("fx"))
        y = both.select(F.col("u").alias("v"), F.col("v").alias("w"), F.col("i").alias("iy"), F.col("fresh").alias("fy"))
        t = new.select(F.col("src").alias("u"), F.col("dst").alias("v"), "i").join(x, "u").join(y, ["v", "w"])
        me = order(F.col("i"), F.col("u"), F.col("v"))
        ok_x = (F.col("fx") == 0) | (me < order(F.col("ix"), F.col("u"), F.col("w")))
        ok_y = (F.col("fy") == 0) | (me < order(F.col("iy"), F.col("v"), F.col("w")))
        t = t.filter(ok_x & ok_y)
        pair = lambda a, b: F.struct(F.least(a, b).alias("u"), F.greatest(a, b).alias("v"))
        gained = t.select(F.explode(F.array(pair("u", "v"), pair("u", "w"), pair("v", "w"))).alias("p")).select("p.u", "p.v", F.lit(1).cast("long").alias("weight"))
        self.weights = materialize(self.weights.unionByName(gained).groupBy("u", "v").agg(F.sum("weight").alias("weight")), "weights")
        self.edges = materialize(every.select("src", "dst"), "edges")
        self.last = batch_id


def transitions(events: DataFrame) -> DataFrame:
    """(src, dst) of consecutive users of an event type within one batch or table."""
    w = Window.partitionBy("event_type").orderBy("ts", "event_id")
    return events.select(F.col("user_id").alias("src"), F.lead("user_id").over(w).alias("dst")).filter("dst IS NOT NULL AND src != dst")


def last_users(events: DataFrame) -> DataFrame:
    """Streaming arcs (event_type, src, dst): the last user of each type is keyed state."""
    import pandas as pd

    def step(key: tuple, frames, state):
        last = state.get[0] if state.exists else None
        out = []
        for f in frames:
            f = f.sort_values(["ts", "event_id"])
            for user in f["user_id"]:
                if last is not None and last != user:
                    out.append((key[0], last, int(user)))
                last = int(user)
        state.update((last,))
        yield pd.DataFrame(out, columns=["event_type", "src", "dst"])

    return events.groupBy("event_type").applyInPandasWithState(step, "event_type string, src long, dst long", "last long", "append", "NoTimeout")
