"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

HEADLINE = [
    "line_edges", "coorder_edges", "triangles", "weights_triangle", "weights_four_clique", "tri_census", "push_fixed_point", "sweep_profile_triangle",
    "cluster_triangle", "cluster_ladder", "coef_local_2", "ego_phi_3", "ego_minima",
]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.host", "127.0.0.1")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from motifclust.operators.cluster import Weighted, local_cluster
    from motifclust.operators.motifs import Motif
    from motifclust.plans import queries as q

    seconds: dict[str, float] = {}
    for name in HEADLINE:
        began = time.perf_counter()
        q.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    # weights once, then many seeds: the cost of a seed after weighting
    began = time.perf_counter()
    weighted = Weighted.of(q.g4(spark, sf_dir), Motif.clique(3))
    seconds["weighting"] = round(time.perf_counter() - began, 3)
    seeds = q.heavy_seeds(weighted.weights, 100)
    began = time.perf_counter()
    local_cluster(weighted, None, seeds).write.format("noop").mode("overwrite").save()
    seconds["hundred_seeds"] = round(time.perf_counter() - began, 3)
    print(
        json.dumps(
            {"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")), "seconds_per_seed": seconds["hundred_seeds"] / 100}
        ),
        flush=True,
    )
    spark.stop()


if __name__ == "__main__":
    main()
