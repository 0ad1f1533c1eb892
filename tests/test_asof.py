"""As-of joins against a plain search."""

import random

import pytest

from freqstream.plans import asof


@pytest.mark.parametrize("chunk", [None, 7, 1000])
def test_newest_row_at_or_before(spark, chunk):
    rng = random.Random(3)
    left = [(i, rng.randrange(60), rng.choice([None, "a", "b", "c"])) for i in range(150)]
    right = [(at, k, at * 10) for k in (None, "a", "b") for at in sorted(rng.sample(range(60), 9))]
    a = spark.createDataFrame(left, "id long, at long, k string")
    b = spark.createDataFrame(right, "at long, k string, v long")
    got = {r["id"]: (r["v"], r["at_since"]) for r in asof.join_asof(a, b, "at", ["k"], chunk).collect()}
    for i, at, k in left:
        seen = max((x for x, y, _ in right if y == k and x <= at), default=None)
        assert got[i] == ((seen * 10, seen) if seen is not None else (None, None))
    assert asof.join_asof(a, b.limit(0), "at", ["k"], chunk).where("v is null").count() == 150
    assert asof.join_asof(a.limit(0), b, "at", ["k"], chunk).count() == 0
