"""Measures over rows of the given tables."""

from freqstream import workloads
from freqstream.operators import baselines, ladder


def test_ladder_space_of_the_stream_itself(spark, tmp_path):
    """450 events, of which two in three are errors: windows of 4, 45 and 450, blocks as the sequential counter holds them."""
    spark.createDataFrame([(i, "error" if i % 3 else "view") for i in range(450)], "event_id long, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    got = {(r["eps"], r["n"]): (r["levels"], r["words"], r["held"]) for r in workloads.queries()["sweep_ladder_space"](spark, str(tmp_path)).collect()}
    ones, want = [i + 1 for i in range(450) if i % 3], {}
    for eps in (0.2, 0.1, 0.05):
        for n in (4, 45, 450):
            plan = ladder.levels(eps, n)
            held = sum(min(cap, len(baselines.sampling_counter(ones, gamma, n, 450)[0])) for _, gamma, cap in plan)
            want[eps, n] = (len(plan), sum(cap for *_, cap in plan), held)
    assert got == want


def test_depth_is_of_plans_that_run(spark, tmp_path):
    """150 events of 100 users, the first 50 of them twice; every plan gives its rows."""
    spark.createDataFrame([(i, i % 100, "error", 1.5) for i in range(150)], "event_id long, user_id long, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    got = {r["method"]: r for r in workloads.queries()["cost_depth_table"](spark, str(tmp_path)).collect()}
    assert {k: r["rows"] for k, r in got.items() if k not in ("sketch", "independent_tree")} == {"histogram": 100, "summary": 100, "sketch_point": 100, "ladder": 1, "ladder_sum": 1, "sliding_predict": 50, "sliding_sift": 150, "sliding_advance": 100, "sliding_prune": 50}
    assert 0 < got["sketch"]["rows"] <= 5 * 100
    assert (got["histogram"]["exchanges"], got["histogram"]["exchanges_run"], got["sliding_sift"]["broadcasts_run"]) == (1, 1, 1)
    assert all(0 < r["exchanges_run"] <= r["exchanges"] for r in got.values())
