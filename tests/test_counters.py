"""Snapshots, capped counters and ladders: worked example, invariants, decrement, overflow, minibatching."""

import random

import pytest
from pyspark.sql import functions as F

from freqstream.functions import snapshots
from freqstream.operators import baselines, counters, ladder, segments
from freqstream.plans import ordinal

EXAMPLE = [1, 4, 6, 8, 9, 11, 14, 17, 20, 22]


def ones_of(spark, positions):
    return spark.createDataFrame([(p,) for p in positions], "pos long")


def test_worked_example(spark):
    ones = ones_of(spark, EXAMPLE)
    row = counters.carry_form(ones, 3, 12, 23).first()
    assert (row["q"], row["carry"], row["value"]) == ([4, 7], 1, 7)
    row = counters.definitional(ones, 3, 12, 23).first()
    assert (row["q"], row["rest"], row["m"]) == ([4, 7], 1, 4)


def reference(positions, gamma, n, t):
    q, carry = baselines.sampling_counter(positions, gamma, n, t)
    return q, carry


def test_snapshot_bounds_random():
    rng = random.Random(3)
    for _ in range(400):
        t, gamma, n = rng.randint(1, 80), rng.randint(1, 6), rng.randint(1, 50)
        ones = [p for p in range(1, t + 1) if rng.random() < rng.choice((0.1, 0.5, 0.95))]
        q, carry = reference(ones, gamma, n, t)
        m = sum(p > t - n for p in ones)
        value = gamma * len(q) + carry
        assert m <= value <= m + 2 * (gamma - 1) + (gamma == 0)
        assert carry < gamma


def state_of(spark, rows):
    return spark.createDataFrame(rows, "key long, " + counters.STATE)


def test_decrement_equals_erasing_the_newest_ones(spark):
    rng = random.Random(5)
    rows, wanted = [], []
    for key in range(60):
        gamma, n, t = rng.randint(1, 5), rng.randint(5, 60), 60
        ones = [p for p in range(1, t + 1) if rng.random() < 0.6]
        q, carry = reference(ones, gamma, 10**6, t)
        value = gamma * len(q) + carry
        r = rng.randint(0, value)
        rows.append((key, gamma, None, 10**6, t, 1, q, carry, ones[-1] if ones else 0, r))
        wanted.append((key, value - r, reference(ones[: len(ones) - r], gamma, 10**6, t)))
    df = spark.createDataFrame(rows, "key long, " + counters.STATE + ", r long")
    got = {x["key"]: x for x in counters.decrement(df, F.col("r")).collect()}
    for key, value, (q, carry) in wanted:
        x = got[key]
        assert x["gamma"] * len(x["q"]) + x["carry"] == value
        assert (x["q"], x["carry"]) == (q, carry)


def test_decrement_beyond_the_value_fails(spark):
    df = state_of(spark, [(1, 2, None, 10, 10, 1, [1], 0, 2)])
    with pytest.raises(Exception, match="decrement exceeds"):
        counters.decrement(df, F.lit(3).cast("long")).collect()


def test_shrink_is_the_shorter_window(spark):
    q, carry = reference(EXAMPLE, 3, 12, 23)
    df = state_of(spark, [(1, 3, None, 12, 23, 1, q, carry, 22)])
    got = df.select(snapshots.shrink(F.col("q"), F.col("gamma"), F.col("t"), F.col("n"), 5).alias("q")).first()["q"]
    assert got == reference(EXAMPLE, 3, 7, 23)[0]


def test_capacity_makes_overflow_a_proof():
    """Keeping one block less would let an overflow happen with fewer than sigma * lambda ones."""
    rng = random.Random(8)
    for _ in range(3000):
        gamma, sigma = rng.randint(1, 4), rng.randint(1, 3)
        lam, n, t = 2 * gamma, rng.randint(4, 60), 60
        ones = [p for p in range(1, t + 1) if rng.random() < rng.choice((0.3, 0.7, 1.0))]
        q, _ = reference(ones, gamma, n, t)
        m = sum(p > t - n for p in ones)
        if len(q) > counters.capacity(sigma, lam, gamma):
            assert m >= sigma * lam


@pytest.mark.parametrize("mu", [7, 25, 100])
def test_state_does_not_depend_on_minibatches(spark, mu):
    rng = random.Random(mu)
    t, n, eps = 100, 40, 0.5
    bits = [rng.random() < 0.7 for _ in range(t)]
    stream = spark.createDataFrame([(i + 1, b) for i, b in enumerate(bits)], "pos long, bit boolean")
    own = ladder.Ladder(spark, eps, n)
    for start in range(0, t, mu):
        stop = min(t, start + mu)
        own.advance(stream.where(F.col("pos").between(start + 1, stop)), F.col("bit"), stop - start)
    est = own.query().first()
    batch = ladder.count_last_n(stream, F.col("bit"), n, eps).first()
    assert (est["est"], est["level"], est["as_of_pos"]) == (batch["est"], batch["level"], batch["as_of_pos"])
    m = sum(bits[-n:])
    assert m <= est["est"] <= (1 + eps) * m


@pytest.mark.parametrize("bits", [[True] * 60, [False] * 60, [True] * 30 + [False] * 60, [True]])
def test_edge_streams(spark, bits):
    stream = spark.createDataFrame([(i + 1, b) for i, b in enumerate(bits)], "pos long, bit boolean")
    for n in (1, 20, 1000):
        m = sum(bits[-n:])
        est = ladder.count_last_n(stream, F.col("bit"), n, 0.2).first()["est"]
        assert m <= est <= 1.2 * m


def test_null_bits_are_zero(spark):
    stream = spark.createDataFrame([(1, None), (2, True)], "pos long, bit boolean")
    assert ladder.count_all(stream, F.col("bit")).first()[0] == 1


def test_sum_with_bound_one_and_bad_values(spark):
    stream = spark.createDataFrame([(i, i % 2) for i in range(1, 50)], "pos long, v long")
    assert ladder.sum_last_n(stream, "v", 1000, 0.1, 1).first()["est"] == 25
    with pytest.raises(Exception, match="outside 0..bound"):
        ladder.sum_last_n(spark.createDataFrame([(1, 5)], "pos long, v long"), "v", 10, 0.1, 3).collect()


def test_incremental_sum(spark):
    values = [(i, (i * 37) % 11) for i in range(1, 61)]
    stream = spark.createDataFrame(values, "pos long, v long")
    own = ladder.SumLadder(spark, 0.3, 20, 10)
    for start in (0, 30):
        own.advance(stream.where(F.col("pos").between(start + 1, start + 30)), "v", 30)
    s = sum(v for _, v in values[-20:])
    est = own.query().first()["est"]
    assert s <= est <= 1.3 * s
    assert est == ladder.sum_last_n(stream, "v", 20, 0.3, 10).first()["est"]


def test_ladder_arguments():
    with pytest.raises(ValueError):
        ladder.levels(1, 100)
    assert ladder.levels(0.1, 5)[-1][1] == 1


def test_rank_over_small_chunks(spark):
    df = spark.createDataFrame([(i, i % 3) for i in range(1, 101)], "pos long, k long")
    got = ordinal.rank(df, ["k"], chunk=7).collect()
    seen = {}
    for r in sorted(got, key=lambda r: r["pos"]):
        seen[r["k"]] = seen.get(r["k"], 0) + 1
        assert r["rank"] == seen[r["k"]]
    assert [r["rank"] for r in sorted(ordinal.rank(df, [], chunk=7).collect(), key=lambda r: r["pos"])] == list(range(1, 101))


def test_segments_round_trip(spark):
    df = spark.createDataFrame([(i, i % 4 == 0) for i in range(1, 13)], "pos long, bit boolean")
    back = segments.expand(segments.compact(df, F.col("bit"), form="array")).collect()
    assert sorted((r["pos"], r["bit"]) for r in back) == [(i, i % 4 == 0) for i in range(1, 13)]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_only_the_window_is_ranked(spark):
    """The filter on positions lies below the exchange that ranks: what is sorted is the window's."""
    stream = spark.range(1, 5001).select(F.col("id").alias("pos"), (F.col("id") % 3 == 0).alias("bit"))
    values = counters.closed_form(segments.compact(stream, F.col("bit")), ladder.level_table(spark, 0.1, 100), 100, 5000)
    optimised = values._jdf.queryExecution().optimizedPlan().toString().splitlines()
    window = next(i for i, line in enumerate(optimised) if "Window [row_number" in line)
    below = [line for line in optimised[window + 1 :] if "Filter" in line or "Range" in line]
    assert "Filter" in below[0] and ">=" in below[0]
    ranked, _ = counters._near(segments.compact(stream, F.col("bit")), 4901, 5000)
    assert ranked.count() == 33 and {r["rank"] for r in ranked.collect()} == set(range(1634, 1667))


@pytest.mark.parametrize("planes", [False, True])
def test_advance_makes_no_pairs(spark, planes):
    """No nested loop, no window without a partition, and levels meet a 1 as an array."""
    stream = spark.range(1, 301).select(F.col("id").alias("pos"), (F.col("id") % 2 == 0).alias("bit"), (F.col("id") % 8).alias("v"))
    if planes:
        own = ladder.SumLadder(spark, 0.2, 50, 7)
        ones, keys, by = segments.bit_planes(stream.select("pos", "v"), "v", 7), ["plane", "level"], ["plane"]
    else:
        own, ones, keys, by = ladder.Ladder(spark, 0.2, 50), segments.compact(stream, F.col("bit")), ["level"], []
    plan = plan_of(counters.advance(own.state, *counters.batch_ones(ones, by), keys, by, 300))
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    sampled = plan_of(counters.sampled_ones(own.state, counters.batch_ones(ones, by)[0], keys, by))
    assert "WindowGroupLimit" in sampled


def test_each_counter_takes_its_newest_samples_only(spark):
    stream = spark.range(1, 2001).select(F.col("id").alias("pos"), F.lit(True).alias("bit"))
    own = ladder.Ladder(spark, 0.5, 100)
    most = own.state.agg(F.max("cap")).first()[0]
    ranked, _ = counters.batch_ones(segments.compact(stream, F.col("bit")), [])
    assert counters.sampled_ones(own.state, ranked, ["level"], []).groupBy("level").count().agg(F.max("count")).first()[0] <= most + 1
    own.advance(stream, F.col("bit"), 2000)
    assert own.query().first()["est"] == ladder.count_last_n(stream, F.col("bit"), 100, 0.5).first()["est"]


def test_several_times_in_one_pass(spark):
    rng = random.Random(2)
    stream = spark.createDataFrame([(i, rng.random() < 0.6) for i in range(1, 201)], "pos long, bit boolean")
    got = {r["as_of_pos"]: r["est"] for r in ladder.count_at(stream, F.col("bit"), 40, 0.3, [10, 77, 200]).collect()}
    assert got == {t: ladder.count_last_n(stream, F.col("bit"), 40, 0.3, t).first()["est"] for t in (10, 77, 200)}


def test_no_global_window_in_plans(spark):
    df = spark.createDataFrame([(i, i % 3) for i in range(1, 50)], "pos long, k long")
    plan = ordinal.rank(df, [])._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan.split("Window")[0] or "Window" not in plan
