"""Buckets against the exact optimum over all lengths, and shards of hot ids."""

import random

import duckdb
import numpy as np
from pyspark.sql import functions as F

from freqstream.llm import packing, queries


def least_padding(top, n, k):
    """The optimum over all lengths by the plain quadratic recursion."""
    items, sums = (np.concatenate([[0], np.cumsum(x)]).astype(float) for x in (n, top * n))
    best = np.concatenate([[0], np.full(len(top), np.inf)])
    for _ in range(k):
        best = np.concatenate([[0], [min(best[j], (best[:j] + top[j - 1] * (items[j] - items[:j]) - (sums[j] - sums[:j])).min()) for j in range(1, len(top) + 1)]])
    return best[-1]


def test_halving_is_exact():
    rng = random.Random(4)
    for _ in range(60):
        top = np.array(sorted(rng.sample(range(1, 4000), rng.randint(1, 90))))
        n = np.array([rng.choice((1, 2, 50, 3000)) for _ in top])
        k = rng.randint(1, 9)
        uppers, padding = packing.choose_buckets(top, n, top * n, k)
        assert padding == least_padding(top, n, k) and len(uppers) <= k and uppers[-1] == top[-1]
        at = np.searchsorted(uppers, top)
        assert padding == int(((np.array(uppers)[at] - top) * n).sum())


def test_gap_to_the_optimum_over_all_lengths(spark):
    """Binned boundaries cost less than one part in PER_OCTAVE of all padded lengths; measured on sf0.1."""
    sf = "/root/testdata/sf0.1"
    top, n = np.array(duckdb.sql(f"SELECT strlen(coalesce(text, '')) AS l, count(*) FROM '{sf}/documents.parquet' GROUP BY 1 ORDER BY 1").fetchall(), np.int64).T
    got = queries.op4_packing(spark, sf).agg(F.sum("padding"), F.sum("bucket_length"), F.count(F.lit(1))).first()
    least = least_padding(top, n, 16)
    assert got[2] == n.sum()
    assert 0 <= got[0] - least <= (top * n).sum() / packing.PER_OCTAVE
    assert (got[1] - (least + (top * n).sum())) / got[1] < 2e-4


def test_null_and_repeated_ids_are_dealt_over_shards(spark, monkeypatch):
    monkeypatch.setattr(packing, "SHARD", 500)
    monkeypatch.setattr(packing, "ALIKE", 300)
    df = spark.range(6000).select(F.when(F.col("id") % 3 == 0, F.lit(7)).alias("doc_id"), F.when(F.col("id") % 2 == 0, 10).otherwise(F.col("id") % 50).alias("length"))
    packed = packing.pack(df, budget=400)
    assert packed.groupBy("doc_id", "length").count().exceptAll(df.groupBy("doc_id", "length").count()).count() == 0
    assert packed.count() == 6000
    shards = packed.groupBy("bucket", F.split("batch_id", "-")[1].alias("shard")).count().collect()
    assert max(r["count"] for r in shards) < 800
    full = packed.groupBy("batch_id").agg(F.sum("bucket_length").alias("s"), F.count(F.lit(1)).alias("c")).where("s > 400 and c > 1")
    assert full.count() == 0
