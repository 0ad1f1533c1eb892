"""As-of joins: the newest row of one table at or before each row of another."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def join_asof(left: DataFrame, right: DataFrame, at: str, by: list[str], chunk: int | None = None) -> DataFrame:
    """``left`` with the columns of the newest row of ``right`` whose ``at`` is not greater and whose ``by`` is equal.

    Null is a key like any other; rows without an earlier one get nulls; of rows of ``right`` with one key and time any
    may be taken.  Both tables are laid one upon the other and each row takes the last one seen of ``right``, so nothing
    is compared by pairs.  With ``chunk``, a key's rows are sorted in runs of so many units of ``at`` and the last row of
    the runs before is carried in, so a common key is not one task's.
    """
    carried = [c for c in right.columns if c not in (at, *by)]
    value = F.struct(F.col(at).alias("_since"), *carried)
    none = F.lit(None).cast(right.select(value.alias("v")).schema["v"].dataType)
    run = (F.floor(F.col(at) / chunk) if chunk else F.lit(0)).alias("_run")
    both = right.select(*by, at, run, value.alias("_seen"), F.lit(0).alias("_side"), F.lit(None).cast(left.select(F.struct(*left.columns).alias("r")).schema["r"].dataType).alias("_row"))
    both = both.unionByName(left.select(*by, at, run, none.alias("_seen"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row")))
    here = Window.partitionBy(*by, "_run").orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("_last", F.last("_seen", ignorenulls=True).over(here)).where("_side = 1")
    if chunk:
        ends = both.where("_side = 0").groupBy(*by, "_run").agg(F.max_by("_seen", at).alias("_end"))
        runs = both.select(*by, "_run").distinct().alias("a").join(ends.alias("b"), [F.col(f"a.{k}").eqNullSafe(F.col(f"b.{k}")) for k in [*by, "_run"]], "left").select(*[F.col("a." + k) for k in [*by, "_run"]], "_end")
        before = Window.partitionBy(*by).orderBy("_run").rowsBetween(Window.unboundedPreceding, -1)
        carry = runs.withColumn("_carry", F.last("_end", ignorenulls=True).over(before)).drop("_end")
        seen = seen.alias("s").join(carry.alias("c"), [F.col(f"s.{k}").eqNullSafe(F.col(f"c.{k}")) for k in [*by, "_run"]], "left")
        seen = seen.select(F.col("s._row").alias("_row"), F.coalesce("s._last", "c._carry").alias("_last"))
    return seen.select("_row.*", *[F.col(f"_last.{c}").alias(c) for c in carried], F.col("_last._since").alias(f"{at}_since"))
