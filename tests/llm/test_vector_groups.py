"""Nearest vectors in large groups of near copies and in small clustered tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from freqstream.llm import nn_descent


def recall(spark, x, step, top=20):
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = nn_descent.nearest(df, F.col("vec_id") % step == 0).toPandas()
    hits = due = 0
    for q in range(0, len(x), step):
        s = x @ x[q]
        s[q] = -np.inf
        want = set(np.argsort(-s)[: min(top, len(x) - 1)].tolist())
        hits, due = hits + len(want & set(got[got.query_id == q]["vec_id"])), due + len(want)
    return hits / due


@pytest.mark.parametrize("size", [1e20, 1e-25])
def test_recall_at_every_size_of_vectors(spark, size):
    rng = np.random.default_rng(7)
    assert recall(spark, size * rng.standard_normal((600, 24)), 30) == 1


def test_vectors_of_uneven_norms_make_hubs(spark, monkeypatch):
    """Few long vectors are in nearly every list: their rows are dealt over parts."""
    monkeypatch.setattr(nn_descent, "_HUB", 100)
    monkeypatch.setattr(nn_descent, "_ASKS", 16)
    rng = np.random.default_rng(8)
    x = rng.standard_normal((1500, 16)) * np.exp(2 * rng.standard_normal(1500))[:, None]
    assert recall(spark, x, 20) >= 0.9


def test_ragged_vectors_end_in_zeros(spark):
    rng = np.random.default_rng(9)
    x = rng.standard_normal((90, 8))
    for i in range(0, 90, 3):
        x[i, 5:] = 0
    rows = [(i, v[:5].tolist() if i % 3 == 0 else v.tolist(), i, i) for i, v in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, n long, code long")
    got = nn_descent.nearest(df, F.col("vec_id") % 9 == 0, top=5).toPandas()
    for q in range(0, 90, 9):
        s = x @ x[q]
        s[q] = -np.inf
        assert got[got.query_id == q].sort_values("rank")["vec_id"].tolist() == np.argsort(-s)[:5].tolist()


@pytest.mark.parametrize("noise", [0.03])
def test_large_group_of_near_copies(spark, noise):
    rng = np.random.default_rng(4)
    x = rng.standard_normal(64) / 8 + noise * rng.standard_normal((1000, 64)) / 8
    assert recall(spark, x / np.linalg.norm(x, axis=1)[:, None], 50) >= 0.99


def test_small_clustered_table_is_whole(spark):
    rng = np.random.default_rng(5)
    x = np.repeat(rng.standard_normal((6, 16)), 10, axis=0) + 0.05 * rng.standard_normal((60, 16))
    assert recall(spark, x, 7) == 1


def test_first_lists_hold_the_degree(spark):
    """One block holds all of a small table; its projections must not give the same half list three times."""
    rng = np.random.default_rng(6)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rng.standard_normal((60, 16)))], "node long, vec array<double>")
    first = nn_descent._first_lists(nn_descent.encode(df), 60, 32, 11)
    assert first.groupBy("u").agg(F.countDistinct("w").alias("n")).agg(F.min("n")).first()[0] >= 32
