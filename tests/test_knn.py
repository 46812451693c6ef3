"""Nearest vectors against all pairs as rows."""

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from relgraph.functions.vectors import dot
from relgraph.operators import corpus


def by_rows(frame, k):
    v = frame.select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    a, b = v.select(F.col("vec_id").alias("dst"), "label", F.col("v").alias("x")), v.select(F.col("vec_id").alias("src"), "label", F.col("v").alias("y"))
    pairs = a.join(b, "label").where("src <> dst").withColumn("s", F.round(dot(F.col("x"), F.col("y")), 9))
    return pairs.withColumn("rk", F.row_number().over(Window.partitionBy("dst").orderBy(F.desc("s"), "src"))).where(F.col("rk") <= k).select("src", "dst")


def test_nearest_are_those_of_all_pairs(spark):
    """Copies, near ties, nulls, labels of one, and vectors without finite numbers."""
    rng = np.random.default_rng(2)
    base = rng.normal(size=(40, 8)).astype(np.float32)
    rows = [(i, int(i % 3), base[i % 40].tolist()) for i in range(300)]
    rows += [(400 + i, 1, (base[i] * np.float32(1 + 1e-7)).tolist()) for i in range(20)]
    rows += [(500, 0, None), (501, 1, [float("nan")] * 8), (502, 2, [float("inf")] + [0.0] * 7), (503, 9, [1.0] * 8), (504, None, [1.0] * 8), (505, 2, [None] + [1.0] * 7)]
    frame = spark.createDataFrame(rows, "vec_id long, label int, embedding array<float>")
    got, want = (sorted(map(tuple, x.collect())) for x in (corpus.nearest(frame, 3), by_rows(frame, 3)))
    assert got == want


def test_no_row_for_each_pair(spark):
    frame = spark.range(3000).select(F.col("id").alias("vec_id"), F.lit(0).alias("label"), F.array(*[F.rand(i).cast("float") for i in range(4)]).alias("embedding")).localCheckpoint()
    plan = corpus.nearest(frame, 3)
    plan.collect()
    rows = plan._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in rows
    assert sorted(map(tuple, plan.collect())) == sorted(map(tuple, by_rows(frame, 3).collect()))
