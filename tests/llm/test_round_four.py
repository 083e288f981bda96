"""Exact substrings: order to a bounded depth, marks, and what travels."""

import numpy as np
from pyspark.sql import functions as F

from motifclust.llm.common import marked, perhaps_in
from motifclust.llm.exact_substrings import remove_repeats
from motifclust.llm.suffix_array import sort_to_depth


def test_order_to_a_depth_against_sorting():
    rng = np.random.default_rng(21)
    for depth in (1, 3, 8, 9, 16, 21):
        for _ in range(20):
            sizes = rng.integers(0, 60, rng.integers(1, 6))
            data = rng.integers(97, 97 + rng.integers(1, 4), int(sizes.sum() + len(sizes))).astype(np.uint8)
            room = np.concatenate([np.arange(n, -1, -1) for n in sizes])
            at, number = sort_to_depth(data, room, depth)
            strings = [data[i : i + depth].tobytes() for i in at]
            assert sorted(at.tolist()) == np.flatnonzero(room >= depth).tolist()
            assert strings == sorted(strings)
            assert number.tolist() == [sorted(set(strings)).index(s) for s in strings]


def test_marks_lose_no_key(spark):
    rows = spark.range(-5000, 5000).select(F.col("id").alias("k"), F.lit("x").alias("t"))
    keys = rows.filter("k % 7 = 0").select("k")
    met = {r["k"]: r["met"] for r in marked(rows, keys, "k").collect()}
    assert len(met) == 10_000 and all(met[k] for k in met if k % 7 == 0)
    assert sum(met.values()) < 1500
    assert perhaps_in(rows, keys, "k", bits=True).columns == ["k", "t"]
    assert perhaps_in(rows, keys.filter("k > 9000"), "k", bits=True).count() == 0


def shuffled(spark) -> int:
    sc = spark.sparkContext
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return sum(stages.apply(k).shuffleWriteBytes() for k in range(stages.size()))


def test_texts_that_lose_nothing_stay_where_they_are(spark):
    rng = np.random.default_rng(22)
    texts = [(k, rng.bytes(10_000).hex()) for k in range(100)]
    docs = spark.createDataFrame(texts, "doc_id long, text string").union(spark.createDataFrame([(100, texts[0][1])], "doc_id long, text string"))
    before = shuffled(spark)
    got = {r["doc_id"]: r["n_removed"] for r in remove_repeats(docs).collect()}
    assert {k for k, n in got.items() if n} == {0, 100}
    assert shuffled(spark) - before < 600_000  # of 2 MB of text
