"""Misra-Gries summaries, sliding frequencies, sketches and the lower bound."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from freqstream.operators import baselines, count_min, frequencies, measures, segments
from freqstream.plans import ordinal


def stream_of(spark, items):
    return spark.createDataFrame([(i + 1, x) for i, x in enumerate(items)], "pos long, item long")


def test_tie_trap(spark):
    """50 batches of {0,0,1,2,3,4}: a cut-off that over-subtracts on ties would lose item 0."""
    state, hist = None, spark.createDataFrame([(0, 2), (1, 1), (2, 1), (3, 1), (4, 1)], "item long, freq long")
    state = frequencies.augment(None, hist, 4)
    for _ in range(4):
        state = frequencies.augment(state, hist, 4)
    assert {r["item"]: r["est"] for r in state.collect()} == {0: 5}


def test_kth_largest_forms(spark):
    df = spark.createDataFrame([(v,) for v in (5, 5, 3, 9, 1)], "v long")
    for k, want in ((1, 9), (2, 5), (3, 5), (5, 1), (6, 0)):
        assert ordinal.kth_largest(df, "v", k).first()[0] == want
        assert ordinal.kth_largest_by_sort(df, "v", k).first()[0] == want


def test_infinite_frequency_bounds(spark):
    rng = random.Random(1)
    items = [min(int(rng.paretovariate(0.7)), 300) for _ in range(3000)]
    stream, own = stream_of(spark, items), frequencies.InfiniteFrequency(0.02)
    for start in range(0, 3000, 1000):
        own.process(stream.where(F.col("pos").between(start + 1, start + 1000)), 1000)
    est = {r["item"]: r["est"] for r in own.state.collect()}
    f = Counter(items)
    assert len(est) <= 50
    assert all(f[x] - 60 <= est.get(x, 0) <= f[x] for x in f)
    told = {r["item"] for r in frequencies.hitters(own.state, 0.1, 0.02, own.m).collect()}
    assert {x for x in f if f[x] >= 300} <= told and not {x for x in told if f[x] <= 240}


def test_sequential_summary_matches_bounds():
    items = [1, 1, 2, 3, 1, 4, 5, 1]
    held = baselines.misra_gries(items, 2)
    assert 4 - 8 / 3 <= held.get(1, 0) <= 4


def test_arguments():
    with pytest.raises(ValueError):
        frequencies.check_eps(0)
    with pytest.raises(ValueError):
        frequencies.check_eps(0.2, 0.1)


def test_unseen_and_null_items(spark):
    df = spark.createDataFrame([("a",), ("a",), (None,)], "item string")
    summary = frequencies.summarize(df, 0.1)
    asked = spark.createDataFrame([("a",), ("z",), (None,)], "item string")
    assert {r["item"]: r["est"] for r in frequencies.estimate(summary, asked).collect()} == {"a": 2, "z": 0, None: 1}


@pytest.fixture(scope="module")
def skewed():
    rng = random.Random(4)
    return [min(int(rng.paretovariate(0.6)), 60) for _ in range(240)]


@pytest.mark.parametrize("kind", [frequencies.SlidingBasic, frequencies.SlidingBounded, frequencies.SlidingEfficient])
def test_sliding_bounds_after_every_batch(spark, skewed, kind):
    n, eps, mu = 100, 0.2, 60
    own, stream = kind(spark, eps, n), stream_of(spark, skewed)
    for start in range(0, 240, mu):
        own.process(stream.where(F.col("pos").between(start + 1, start + mu)), mu)
        t = start + mu
        f = Counter(skewed[max(0, t - n) : t])
        est = {r["item"]: r["est"] for r in own.estimates().collect()}
        assert all(f[x] - eps * n <= est.get(x, 0) <= f[x] for x in set(f) | set(est))


def test_efficient_equals_bounded(spark, skewed):
    stream = stream_of(spark, skewed)
    states = [frequencies.run(k(spark, 0.7, 100), stream, 80).state.orderBy("item").collect() for k in (frequencies.SlidingBounded, frequencies.SlidingEfficient)]
    assert [r.asDict() for r in states[0]] == [{k: r[k] for k in states[0][0].asDict()} for r in states[1]]
    assert len(states[0]) <= 12


KINDS = [frequencies.SlidingBasic, frequencies.SlidingBounded, frequencies.SlidingEfficient]


@pytest.mark.parametrize("kind", KINDS)
def test_null_is_an_item(spark, kind):
    items = [None if i % 2 else i % 7 for i in range(160)]
    stream = spark.createDataFrame([(i + 1, x) for i, x in enumerate(items)], "pos long, item long")
    own = frequencies.run(kind(spark, 0.2, 80), stream, 40)
    f = Counter(items[-80:])
    got = {r["item"]: r["est"] for r in own.estimates().collect()}
    assert all(f[x] - 16 <= got.get(x, 0) <= f[x] for x in f) and got[None] >= 24
    bare = frequencies.run(kind(spark, 0.2, 80, null_as_item=False), stream, 40)
    assert {r["item"]: r["est"] for r in bare.estimates().collect()} == {x: e for x, e in got.items() if x is not None}


def test_bounded_and_efficient_agree_on_nulls(spark):
    rng = random.Random(11)
    items = [rng.choice([None, None, 1, 2, 3, *range(4, 40)]) for _ in range(240)]
    stream = spark.createDataFrame([(i + 1, x) for i, x in enumerate(items)], "pos long, item long")
    a, b = (frequencies.run(k(spark, 0.7, 100), stream, 80).state for k in KINDS[1:])
    assert a.exceptAll(b.select(*a.columns)).count() == b.select(*a.columns).exceptAll(a).count() == 0
    assert a.where("item is null").count() == 1


@pytest.mark.parametrize("kind", KINDS)
def test_no_items_yet(spark, kind):
    own = kind(spark, 0.2, 80, "long")
    empty = spark.createDataFrame([], "pos long, item long")
    assert own.estimates().count() == own.hitters(0.5).count() == 0
    own.process(empty, 0)
    assert frequencies.run(own, empty, 10).estimates().columns == ["item", "est", "as_of_pos"]
    own.process(spark.createDataFrame([(1, 5)], "pos long, item long"), 1)
    assert [(r["item"], r["est"] in (0, 1), r["as_of_pos"]) for r in own.estimates().collect()] == [(5, True, 1)]


def test_no_items_in_summaries(spark):
    own = frequencies.InfiniteFrequency(0.1, "long")
    assert own.estimates().count() == 0
    own.process(spark.createDataFrame([], "item long"))
    assert own.estimates().count() == 0 and own.m == 0
    own.process(spark.createDataFrame([(None,), (3,), (None,)], "item long"))
    assert {r["item"]: r["est"] for r in own.estimates().collect()} == {None: 2, 3: 1}
    bare = frequencies.InfiniteFrequency(0.1, "long", null_as_item=False)
    bare.process(spark.createDataFrame([(None,), (3,), (None,)], "item long"))
    assert bare.m == 3 and [r["item"] for r in bare.estimates().collect()] == [3]


@pytest.mark.parametrize("kind", ["long", "string"])
def test_sketch_counts_nulls(spark, kind):
    df = spark.createDataFrame([(None if i % 2 else i % 9,) for i in range(100)], "item long").select(F.col("item").cast(kind).alias("item"))
    own = count_min.CountMin(0.01, 0.01)
    got = {r["item"]: r["est"] for r in own.point(df, own.cells(df)).collect()}
    assert got[None] == 50 and sum(v for k, v in got.items() if k is not None) == 50
    error = measures.sketch_error(own.point(df, own.cells(df)), segments.histogram(df), 0.01, 100).first()
    assert (error["items"], error["below"]) == (10, 0)


def test_sequential_sliding_summary_keeps_its_bound_and_space():
    rng = random.Random(5)
    for _ in range(40):
        n, eps = rng.randint(20, 120), rng.choice((0.3, 0.6, 0.9))
        items = [min(int(rng.paretovariate(0.5)), 80) for _ in range(300)]
        own = baselines.SlidingSummary(eps, n)
        for pos, x in enumerate(items, 1):
            own.add(x, pos)
            own.expire(pos)
            if pos % 37 == 0:
                f, est = Counter(items[max(0, pos - n) : pos]), dict(own.estimates())
                assert all(f[x] - eps * n <= est.get(x, 0) <= f[x] for x in set(f) | set(est))
        assert own.most <= own.size


def test_merge_cost(spark):
    stream = stream_of(spark, [i % 50 for i in range(800)])
    parts = baselines.independent_of_histograms(stream, 20, 8, 800)
    row = baselines.merge_cost(spark.createDataFrame([(p, i, 2) for p in range(8) for i in range(20)], "part int, item long, est long"), 20, 8).first()
    assert (row["p"], row["rows_held"], row["rows_flat"], row["rounds"], row["rows_on_path"]) == (8, 160, 160, 3, 120)
    assert parts.count() == 0  # 50 items of equal counts each: the cut-off takes all
    plan = baselines.merge_tree(parts, 20, 8)
    assert measures.depth(plan)["exchanges"] <= 10


def test_batch_not_shorter_than_window(spark):
    items = [1] * 50 + [2] * 30
    own = frequencies.SlidingEfficient(spark, 0.5, 20)
    own.process(stream_of(spark, items), 80)
    assert {r["item"]: r["est"] for r in own.estimates().collect()} == {2: 20}


def test_sketch_never_below_and_mergeable(spark):
    items = [i % 97 for i in range(5000)]
    df = stream_of(spark, items)
    own = count_min.CountMin(0.05, 0.05)
    cells = own.cells(df)
    est = {r["item"]: r["est"] for r in own.point(df, cells).collect()}
    f = Counter(items)
    assert all(f[x] <= est[x] for x in f)
    assert sum(est[x] > f[x] + 250 for x in f) <= 0.05 * len(f) + 1
    halves = count_min.merge(own.cells(df.where("pos <= 2500")), own.cells(df.where("pos > 2500")))
    assert cells.exceptAll(halves).count() == 0
    seq = baselines.cms_sequential(df, own.d, own.w, 1)
    assert {tuple(r) for r in seq.collect()} == {tuple(r) for r in cells.select("row", "col", "cnt").collect()}


def test_dyadic(spark):
    df = spark.createDataFrame([(i % 50,) for i in range(5000)], "v long")
    own = count_min.Dyadic(6, 0.01, 0.01)
    cells = own.cells(df, "v")
    got = {(r["lo"], r["hi"]): r["est"] for r in own.range(cells, [(0, 63), (10, 19), (49, 49)]).collect()}
    assert got == {(0, 63): 5000, (10, 19): 1000, (49, 49): 100}
    assert [r["value"] for r in own.quantiles(cells, 5000, [0.5, 1.0]).collect()] == [24, 49]
    assert own.hitters(cells, 5000, 0.02).count() == 50
    assert sum(1 << lv for lv, _ in own.cover(7, 33)) == 27


def test_independent_summaries(spark):
    rng = random.Random(2)
    items = [min(int(rng.paretovariate(0.8)), 200) for _ in range(4000)]
    stream, f = stream_of(spark, items), Counter(items)
    parts = baselines.independent(stream, 20, 8, 4000)
    for merged in (baselines.merge_flat(parts, 20), baselines.merge_tree(parts, 20, 8)):
        est = {r["item"]: r["est"] for r in merged.collect()}
        assert len(est) <= 20
        assert all(f[x] - 4000 / 20 <= est.get(x, 0) <= f[x] for x in f)


def test_sequential_counters_within_eps():
    rng = random.Random(9)
    for _ in range(200):
        n, t, eps = rng.randint(5, 80), 150, 0.25
        ones = [p for p in range(1, t + 1) if rng.random() < 0.5]
        m = sum(p > t - n for p in ones)
        eh, wave = baselines.ExponentialHistogram(eps, n), baselines.Wave(eps, n)
        for p in ones:
            eh.expire(p)
            eh.add(p)
            wave.add(p)
        eh.expire(t)
        assert abs(eh.estimate() - m) <= eps * m + 1
        assert abs(wave.estimate(t) - m) <= eps * m + 1


def test_twin_fools_a_skipping_method(spark):
    stream = stream_of(spark, list(range(100)))
    row = measures.fooled(stream, F.col("pos") <= 80, -1, 0.2, 100, segments.histogram).first()
    assert row["y_is_heavy"] and not row["y_is_reported"]
    assert measures.examined_needed(100, 0.2) == 80


def test_hitter_measure(spark):
    exact = spark.createDataFrame([("a", 50), ("b", 30), ("c", 20)], "item string, freq long")
    told = spark.createDataFrame([("b",), ("c",)], "item string")
    row = measures.hitters(told, exact, 0.4, 0.1, 100).first()
    assert (row["missed"], row["forbidden"], row["reported"]) == (1, 2, 2)


def test_survivors_are_broadcast_before_any_shuffle(spark):
    stream = stream_of(spark, [1, 1, 2])
    plan = frequencies.sift(stream, stream.select("item").distinct(), 10)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan
