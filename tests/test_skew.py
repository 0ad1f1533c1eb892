"""Joins on heavy keys."""

from pyspark.sql import functions as F

from freqstream.plans import skew


def test_heavy_keys_are_dealt_and_nothing_is_lost(spark):
    left = spark.createDataFrame([(i, 7 if i % 3 else i) for i in range(3000)] + [(5000, None)], "id long, k long")
    right = spark.range(0, 4000).select(F.col("id").alias("k"), (F.col("id") * 2).alias("v"))
    heavy = skew.heavy_keys(left, "k", 3000, least=100, share=10)
    assert [(r["k"], r["parts"]) for r in heavy.collect()] == [(7, 7)]
    got = skew.join_heavy(left, right, "k", heavy, F.col("id"))
    assert got.columns == ["k", "id", "v"]
    assert sorted(map(tuple, got.collect())) == sorted((k, i, 2 * k) for i, k in ((i, 7 if i % 3 else i) for i in range(3000)))


def test_no_heavy_keys(spark):
    left = spark.range(100).select(F.col("id").alias("k"))
    assert skew.heavy_keys(left, "k", 100).count() == 0
    assert skew.join_heavy(left, left.withColumn("v", F.lit(1)), "k", skew.heavy_keys(left, "k", 100), F.col("k")).count() == 100
