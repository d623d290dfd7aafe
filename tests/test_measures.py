"""Cost and accuracy measures."""

import numpy as np
from pyspark.sql import functions as F

from thetaweave.plans import measures


def test_insertion_cost_orders_the_designs():
    v = np.random.default_rng(1).random(40_000)
    cost = {k: measures.insertion_cost(v, 20_000, 2_000, k, 2_000) for k in ("btree", "two_tier", "merge_tree")}
    assert all(c["inserts"] == 2_000 and c["seconds"] > 0 for c in cost.values())
    assert cost["two_tier"]["comparisons"] < cost["btree"]["comparisons"] and cost["merge_tree"]["comparisons"] < cost["btree"]["comparisons"]


def test_merge_cost_and_throughput():
    v = np.random.default_rng(2).random(200_000)
    out = measures.merge_cost(v, v[::-1], [1_000, 200_000])
    assert out[1]["seconds"] > out[0]["seconds"]
    assert measures.throughput([{"processedRowsPerSecond": x, "numInputRows": 1} for x in (10.0, 30.0)]) == {"mean": 20.0, "std": 10.0, "max": 30.0}
    assert measures.throughput([])["max"] == 0.0


def test_completeness_measure(spark):
    a, b = spark.range(0, 8).withColumn("x", F.lit(1)), spark.range(2, 12).withColumn("x", F.lit(1))
    assert measures.compare_exact(a, b) == {"recall": 0.6, "precision": 0.75}


def test_latency_model_is_a_queue(spark):
    df = spark.range(60).select(F.col("id").alias("seq"))
    got = {r.probe_id: r.latency_us for r in measures.latency_model(df, 3, 1000, 4_000).collect()}
    for lane in range(3):
        free = 0
        for i in range(lane, 60, 3):
            done = max(i * 1000, free) + 4_000
            assert got[i] == done - i * 1000
            free = done
