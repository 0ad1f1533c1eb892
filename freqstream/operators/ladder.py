"""Sliding-window counts, sums, means, histograms and norms from ladders of capped counters."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import ordinal
from ..session import materialize
from . import counters, segments


def levels(eps, n: int) -> list[tuple[int, int, int]]:
    """``(level, gamma, cap)`` from the coarsest counter to one that is exact.

    Level i allows an additive error of eps * n / 2**i and holds sigma = 2 / eps of it; the last level is the
    first whose error is below one.  Rationals, so that no rounding moves a level.
    """
    eps = Fraction(str(eps))
    if not 0 < eps < 1:
        raise ValueError("eps must lie between 0 and 1")
    out, i = [], 0
    while True:
        lam = eps * n / 2**i
        gamma = counters.block_length(lam)
        out.append((i, gamma, counters.capacity(2 / eps, lam, gamma)))
        if lam < 1:
            return out
        i += 1


def level_table(spark: SparkSession, eps, n: int) -> DataFrame:
    return spark.createDataFrame(levels(eps, n), "level int, gamma long, cap long")


def pick(values: DataFrame, by: list[str] | None = None) -> DataFrame:
    """The estimate of the finest counter that has not overflowed, and its level."""
    fine = values.where(~F.col("overflowed"))
    return fine.groupBy(*(by or [])).agg(F.max_by("value", "level").alias("est"), F.max("level").alias("level"))


def count_last_n(stream: DataFrame, bit: Column, n: int, eps, t: int | None = None, by: list[str] | None = None) -> DataFrame:
    """Number of 1s among the last ``n`` positions, from m to (1 + eps) m, as of position ``t``."""
    t = ordinal.length(stream) if t is None else t
    ones = segments.compact(stream, bit, by)
    values = counters.closed_form(ones, level_table(stream.sparkSession, eps, n), n, t, by)
    picked = pick(values, by)
    if not by:
        # No 1 at all leaves no group.
        picked = picked.agg(F.coalesce(F.max("est"), F.lit(0)).alias("est"), F.max("level").alias("level"))
    return picked.withColumn("as_of_pos", F.lit(t).cast("long"))


def count_at(stream: DataFrame, bit: Column, n: int, eps, ends: list[int]) -> DataFrame:
    """``count_last_n`` as of each position of ``ends``, in one pass."""
    values = counters.closed_form(segments.compact(stream, bit), level_table(stream.sparkSession, eps, n), n, [*ends, max(ends)], None)
    picked = pick(values, ["t"])
    asked = stream.sparkSession.createDataFrame([(e,) for e in sorted(set(ends))], "t long")
    return asked.join(picked, "t", "left").select(F.coalesce("est", F.lit(0)).alias("est"), "level", F.col("t").alias("as_of_pos"))


def count_all(stream: DataFrame, bit: Column) -> DataFrame:
    """Number of 1s of the whole stream; exact."""
    return segments.norm0(stream, bit)


class Ladder:
    """Incremental sliding count: state of all levels, advanced a minibatch at a time."""

    def __init__(self, spark: SparkSession, eps, n: int):
        self.t, self.path = 0, None
        self.state = counters.new_state(level_table(spark, eps, n), n, 0)

    def advance(self, batch: DataFrame, bit: Column, mu: int) -> None:
        """Take in the next ``mu`` positions."""
        ranked, counted = counters.batch_ones(segments.compact(batch, bit), [])
        self.state, path = materialize(counters.advance(self.state, ranked, counted, ["level"], [], mu), "ladder", [self.path] if self.path else [])
        self.t, self.path = self.t + mu, path

    def query(self) -> DataFrame:
        shown = counters.query(self.state).withColumn("overflowed", F.col("status") == "OVERFLOWED")
        return pick(shown).withColumn("as_of_pos", F.lit(self.t).cast("long"))


def sum_last_n(stream: DataFrame, value: str, n: int, eps, bound: int, t: int | None = None) -> DataFrame:
    """Sum of the last ``n`` integers of 0..``bound``, from s to (1 + eps) s: one ladder a bit plane."""
    t = ordinal.length(stream) if t is None else t
    planes = segments.bit_planes(stream.select("pos", value), value, bound)
    values = counters.closed_form(planes, level_table(stream.sparkSession, eps, n), n, t, ["plane"])
    weight = F.expr("shiftleft(1L, plane)").cast("decimal(20,0)")
    total = pick(values, ["plane"]).agg(F.coalesce(F.sum(F.col("est") * weight), F.lit(0)).cast("decimal(38,0)").alias("est"))
    return total.select(F.col("est").cast("long").alias("est"), F.lit(t).cast("long").alias("as_of_pos"))


def sum_all(stream: DataFrame, value: str) -> DataFrame:
    return stream.agg(F.sum(F.col(value).cast("long")).alias("total"))


def mean_last_n(stream: DataFrame, value: str, n: int, eps, bound: int, t: int | None = None) -> DataFrame:
    """The sum over the window's length (shorter while the stream is young)."""
    t = ordinal.length(stream) if t is None else t
    summed = sum_last_n(stream, value, n, eps, bound, t)
    return summed.select((F.col("est") / F.lit(float(max(1, min(n, t))))).alias("est"), "as_of_pos")


def histogram_last_n(stream: DataFrame, bucket: Column, n: int, eps, t: int | None = None) -> DataFrame:
    """Each bucket's count over the window, every bucket being one bit stream."""
    t = ordinal.length(stream) if t is None else t
    named = stream.select("pos", bucket.alias("bucket"))
    values = counters.closed_form(named, level_table(stream.sparkSession, eps, n), n, t, ["bucket"])
    return pick(values, ["bucket"]).select("bucket", "est").withColumn("as_of_pos", F.lit(t).cast("long"))


def norm_last_n(stream: DataFrame, value: str, p: int, n: int, eps, bound: int, t: int | None = None) -> DataFrame:
    """The p-norm of the window's values: the p-th root of a sliding sum of p-th powers."""
    powered = stream.select("pos", F.expr("1L" + f" * cast({value} as long)" * p).alias("_power"))
    summed = sum_last_n(powered, "_power", n, eps, bound**p, t)
    return summed.select(F.pow(F.col("est").cast("double"), 1.0 / p).alias("est"), "as_of_pos")


class SumLadder:
    """Incremental sliding sum."""

    def __init__(self, spark: SparkSession, eps, n: int, bound: int):
        self.bound, self.t, self.path = bound, 0, None
        grid = spark.createDataFrame([(p, *row) for p in range(segments.plane_count(bound)) for row in levels(eps, n)], "plane int, level int, gamma long, cap long")
        self.state = counters.new_state(grid, n, 0)

    def advance(self, batch: DataFrame, value: str, mu: int) -> None:
        ranked, counted = counters.batch_ones(segments.bit_planes(batch.select("pos", value), value, self.bound), ["plane"])
        self.state, path = materialize(counters.advance(self.state, ranked, counted, ["plane", "level"], ["plane"], mu), "sum-ladder", [self.path] if self.path else [])
        self.t, self.path = self.t + mu, path

    def query(self) -> DataFrame:
        shown = counters.query(self.state).withColumn("overflowed", F.col("status") == "OVERFLOWED")
        total = pick(shown, ["plane"]).agg(F.sum(F.col("est") * F.expr("shiftleft(1L, plane)")).alias("est"))
        return total.withColumn("as_of_pos", F.lit(self.t).cast("long"))
