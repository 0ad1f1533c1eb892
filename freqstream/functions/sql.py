"""Functions that SQL text can call, and state tables as views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType


def register(spark: SparkSession) -> None:
    """``snapshot_value(q, carry, gamma)``, ``cms_column(key, a1, a2, b, w)`` as SQL expressions and the table
    functions ``ladder_levels(eps, n)`` and ``dyadic_cover(bits, lo, hi)``."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION snapshot_value(q ARRAY<BIGINT>, carry BIGINT, gamma BIGINT) RETURNS BIGINT RETURN gamma * size(q) + carry")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cms_column(x BIGINT, a1 BIGINT, a2 BIGINT, b BIGINT, w BIGINT) RETURNS BIGINT RETURN (((a1 * shiftright(x, 30)) % 2147483647 + (a2 * (x & 1073741823)) % 2147483647 + b) % 2147483647) % w")
    spark.udtf.register("ladder_levels", F.udtf(LadderLevels, returnType="level int, gamma bigint, cap bigint"))
    spark.udtf.register("dyadic_cover", F.udtf(DyadicCover, returnType="level int, node bigint"))
    spark.udf.register("is_power_of_two", F.pandas_udf(_power_of_two, LongType()))


class LadderLevels:
    """The levels of a ladder as a table."""

    def eval(self, eps: str, n: int):
        from ..operators import ladder

        yield from ladder.levels(eps, n)


class DyadicCover:
    """The binary intervals that make up a range as a table."""

    def eval(self, bits: int, lo: int, hi: int):
        from ..operators.count_min import Dyadic

        yield from Dyadic(bits, 0.5, 0.5).cover(lo, hi)


def _power_of_two(x):
    return ((x > 0) & ((x & (x - 1)) == 0)).astype("int64")


def view(df: DataFrame, name: str) -> DataFrame:
    """``df`` under a name that SQL can use."""
    df.createOrReplaceTempView(name)
    return df
