"""Table functions beside rows of the given tables."""

from freqstream import workloads
from freqstream.operators import ladder


def test_levels_follow_the_tables_lengths(spark, tmp_path):
    held = {"a": 700, "b": 1, None: 30}
    spark.createDataFrame([(k,) for k, n in held.items() for _ in range(n)], "event_type string").write.parquet(f"{tmp_path}/events.parquet")
    got = sorted((tuple(r) for r in workloads.queries()["op_udtf_levels"](spark, str(tmp_path)).collect()), key=str)
    assert got == sorted(((k, n, *row) for k, n in held.items() for row in ladder.levels("0.1", n)), key=str)


def test_cover_makes_up_the_range_of_every_order(spark, tmp_path):
    lines = [(1, 7.0), (1, 33.0), (2, 7.0), (2, 9.0), (2, 33.0), (3, 50.0), (4, None), (5, None), (5, 2.0), (None, 1.0), (None, 3.0)]
    spark.createDataFrame(lines, "l_orderkey long, l_quantity double").write.parquet(f"{tmp_path}/lineitem.parquet")
    made = {}
    for r in workloads.queries()["op_udtf_cover"](spark, str(tmp_path)).collect():
        made.setdefault((r["lo"], r["hi"], r["orders"]), []).extend(range(r["node"] << r["level"], (r["node"] + 1) << r["level"]))
    assert {k: sorted(v) for k, v in made.items()} == {(lo, hi, n): list(range(lo, hi + 1)) for lo, hi, n in ((7, 33, 2), (50, 50, 1), (2, 2, 1), (1, 3, 1))}
