"""Physical plans: what is pushed down, what is broadcast, and what must not occur."""

import re

import pytest
from pyspark.sql import functions as F

from freqstream import workloads
from freqstream.operators import count_min, counters, frequencies, ladder, measures, segments
from freqstream.session import scope, table


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def lone_windows(plan):
    """Windows that one task sorts for all rows."""
    lines = plan.splitlines()
    return [a for a, b, c in zip(lines, lines[1:], lines[2:], strict=False) if re.search(r"\bWindow \[", a) and "SinglePartition" in b + c]


QUERIES = ["hist_tokens", "mg_tokens_oneshot", "hh_tokens", "basic_count_returns", "basic_count_by_type", "sum_quantity_last_n", "cms_cells_user", "cms_point_tokens", "cms_range_quantity", "snapshot_error_g8", "hist_last_n_type", "mg_tokens_4_batches", "op_asof_batch_state"]


@pytest.mark.parametrize("name", QUERIES)
def test_no_single_task_sorts_a_stream(spark, sf, name):
    with scope(spark):
        plan = plan_of(workloads.queries()[name](spark, sf))
    assert not lone_windows(plan), lone_windows(plan)
    assert "CartesianProduct" not in plan and "Python" not in plan


def test_filters_and_columns_reach_the_scan(spark, sf):
    plan = plan_of(workloads.queries()["op_scan_project_filter"](spark, sf))
    pushed = re.search(r"PushedFilters: \[([^\]]*)\]", plan)[1]
    assert "GreaterThan(value,100" in pushed and "In(event_type" in pushed
    read = re.search(r"ReadSchema: struct<([^>]*)>", plan)[1]
    assert sorted(c.split(":")[0] for c in read.split(",")) == ["event_id", "event_type", "value"]


def test_histogram_is_one_exchange_with_partial_counts(spark, sf):
    events = table(spark, sf, "events")
    plan = plan_of(segments.histogram(events, "user_id"))
    assert measures.depth(segments.histogram(events, "user_id")) == {"exchanges": 1, "broadcasts": 0}
    assert "partial_count" in plan and "ReadSchema: struct<user_id:bigint>" in plan


def test_summary_joins_the_histogram_before_its_exchange(spark):
    """State and minibatch meet in one exchange by item, not in a join of two."""
    batch = spark.range(1000).select((F.col("id") % 37).alias("item"))
    state = spark.range(5).select(F.col("id").alias("item"), F.lit(3).cast("long").alias("est"))
    plan = plan_of(frequencies.augment(state, segments.histogram(batch), 10))
    assert "SortMergeJoin" not in plan and "BroadcastHashJoin" not in plan and "Union" in plan


@pytest.mark.parametrize("size, kind", [(10, "BroadcastHashJoin"), (frequencies.BROADCAST_SURVIVORS + 1, "SortMergeJoin")])
def test_survivors_are_broadcast_by_their_bound(spark, size, kind):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        stream = spark.range(1000).select(F.col("id").alias("pos"), (F.col("id") % 7).alias("item"))
        plan = plan_of(frequencies.sift(stream, stream.select("item").distinct(), size))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert kind in plan


def test_sketch_counts_items_before_it_spreads_them(spark, sf):
    plan = plan_of(count_min.CountMin(0.01, 0.01).cells(table(spark, sf, "events"), "user_id"))
    assert plan.index("Generate") < plan.rindex("partial_count") and measures.depth(segments.histogram(table(spark, sf, "events"), "user_id"))["exchanges"] == 1


def test_ladder_exchanges_are_few(spark):
    stream = spark.range(1, 5001).select(F.col("id").alias("pos"), (F.col("id") % 3 == 0).alias("bit"))
    values = counters.closed_form(segments.compact(stream, F.col("bit")), ladder.level_table(spark, 0.1, 100), 100, 5000)
    assert measures.depth(values)["exchanges"] <= 12 and not lone_windows(plan_of(values))
