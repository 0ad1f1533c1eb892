"""Connected components, hubs among them."""

import random

import pytest

from freqstream.plans import components, skew


@pytest.mark.parametrize("least", [skew.LEAST, 5])
def test_components(spark, monkeypatch, least):
    """Stars, chains and loose pairs; with small parts every hub is dealt over several."""
    monkeypatch.setattr(components, "LEAST", least)
    rng = random.Random(6)
    links = [(1000, i) for i in range(120)] + [(i, i + 1) for i in range(2000, 2060)] + [(3000 + 2 * i, 3001 + 2 * i) for i in range(20)] + [(7, 2030), (5, 5)]
    rng.shuffle(links)
    df = spark.createDataFrame([(a, b) if rng.random() < 0.5 else (b, a) for a, b in links], "u long, v long")
    got = {r["node"]: r["root"] for r in components.components(df).collect()}
    wanted = {i: 0 for i in [*range(120), 1000, *range(2000, 2061)]} | {3000 + i: 3000 + i // 2 * 2 for i in range(40)}
    assert got == wanted
