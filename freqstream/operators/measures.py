"""Cost and accuracy measures, and the lower-bound harness."""

from __future__ import annotations

import re
from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from . import segments

# ---- cost -------------------------------------------------------------------------------------------


def depth(df: DataFrame) -> dict[str, int]:
    """Dependent steps of a plan: exchanges and broadcasts."""
    return _steps(df._jdf.queryExecution().executedPlan().toString())


def depth_of_run(df: DataFrame) -> dict[str, int]:
    """The same of the plan that ran (one that is used twice runs once), and the rows, which the tasks count."""
    ran = df._jdf.queryExecution()
    rows = ran.toRdd().count()
    return _steps(ran.executedPlan().toString().split("== Initial Plan ==")[0]) | {"rows": rows}


def _steps(plan: str) -> dict[str, int]:
    return {"exchanges": len(re.findall(r"(?<!Broadcast)Exchange (?:hash|range|Single|Round|REPARTITION)", plan)), "broadcasts": len(re.findall("BroadcastExchange", plan))}


def observed_rows(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """``df`` with a counter of its rows, read after an action: the work of a step."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def summary_words(state: DataFrame) -> DataFrame:
    """Words of a summary: an item and a count a row."""
    return state.agg((2 * F.count(F.lit(1))).alias("words"))


def sketch_words(d: int, w: int) -> int:
    return d * w


def amortised(work: int, mu: int) -> float:
    """Work for each item of a minibatch."""
    return work / mu


def is_work_optimal(mu: int, eps) -> bool:
    """Whether minibatches are at least 1/eps items, where no deterministic method does less work."""
    return mu * Fraction(str(eps)) >= 1


def compare_independent(size: int, p: int) -> dict[str, int]:
    """Memory of one shared summary and of p separate ones, and rows that a flat merge reads."""
    return {"shared": size, "independent": p * size, "ratio": p, "merge_rows": p * size}


# ---- accuracy ---------------------------------------------------------------------------------------


def relative(est: Column, m: Column) -> Column:
    """(est - m) / m; 0 where both are 0."""
    return F.when(m == 0, F.when(est == 0, 0.0).otherwise(F.lit(float("inf")))).otherwise((est - m) / m)


def additive(est: Column, f: Column, m: Column | int) -> Column:
    """(f - est) / m."""
    return (f - est) / m


def within_relative(est: DataFrame, exact: DataFrame, truth: str, eps) -> DataFrame:
    """``(m, est, lower_ok, upper_ok)`` of one-row answers: m <= est <= (1 + eps) m."""
    e = Fraction(str(eps))
    met = est.crossJoin(F.broadcast(exact))
    m = F.col(truth).cast("long")
    return met.select(m.alias("m"), "est", (F.col("est") >= m).alias("lower_ok"), (F.col("est") * e.denominator <= m * (e.numerator + e.denominator)).alias("upper_ok"))


def hitters(reported: DataFrame, exact: DataFrame, phi, eps, m: int) -> DataFrame:
    """Missed and forbidden items (both must be 0), items in between, and how many were reported."""
    phi, eps = Fraction(str(phi)), Fraction(str(eps))
    low = phi - eps
    met = exact.alias("x").join(reported.select(F.col("item").alias("_i"), F.lit(True).alias("told")), F.col("x.item").eqNullSafe(F.col("_i")), "full")
    f, told = F.coalesce("freq", F.lit(0)), F.coalesce("told", F.lit(False))
    heavy, light = f * phi.denominator >= F.lit((phi * m * phi.denominator).numerator), f * low.denominator <= F.lit(int(low * m * low.denominator))
    return met.agg(F.count_if(heavy & ~told).alias("missed"), F.count_if(light & told).alias("forbidden"), F.count_if(~heavy & ~light & told).alias("between"), F.count_if(told).alias("reported"))


def sketch_error(est: DataFrame, exact: DataFrame, eps: float, m: int) -> DataFrame:
    """Items, items below the truth (must be 0), and the share of items over f + eps m."""
    met = exact.alias("x").join(est.select(F.col("item").alias("_i"), "est"), F.col("x.item").eqNullSafe(F.col("_i")))
    return met.agg(F.count(F.lit(1)).alias("items"), F.count_if(F.col("est") < F.col("freq")).alias("below"), F.avg((F.col("est") > F.col("freq") + eps * m).cast("double")).alias("over_share"))


def snapshot_bound(snapshot: DataFrame, m: DataFrame, gamma: int) -> DataFrame:
    """m <= value <= m + 2 gamma for one-row answers (columns value, m)."""
    met = snapshot.select("value").crossJoin(F.broadcast(m.select("m")))
    return met.select("m", (F.col("value") >= F.col("m")).alias("lower_ok"), (F.col("value") <= F.col("m") + 2 * gamma).alias("upper_ok"))


def counter_bound(values: DataFrame, m: DataFrame, eps, n: int) -> DataFrame:
    """For each level: m <= value <= m + lambda, or an overflow that proves m >= sigma lambda."""
    e = Fraction(str(eps))
    met = values.crossJoin(F.broadcast(m.select("m")))
    lam = F.lit(float(e * n)) / F.pow(F.lit(2.0), F.col("level"))
    fits = (F.col("value") >= F.col("m")) & (F.col("value") <= F.col("m") + lam)
    proves = F.col("m") >= float(2 / e) * lam
    return met.select("level", F.when(F.col("overflowed"), proves).otherwise(fits).alias("ok"))


def sliding_budget(eps, n: int) -> dict[str, float]:
    """How a windowed frequency's error may split: pruning and counters."""
    e = float(Fraction(str(eps)))
    return {"pruning": 5 * e * n / 8, "counter": e * n / 4, "total": 7 * e * n / 8}


# ---- lower bound ------------------------------------------------------------------------------------


def examined_needed(n: int, phi) -> int:
    """Items that any deterministic method must look at to find all hitters of a stream of ``n``."""
    return int((1 - Fraction(str(phi))) * n)


def twin(stream: DataFrame, examined: Column, y) -> DataFrame:
    """The stream with every position that was not looked at holding ``y``."""
    return stream.withColumn("item", F.when(examined, F.col("item")).otherwise(F.lit(y)))


def fooled(stream: DataFrame, examined: Column, y, phi, m: int, method: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """A method that looks at ``examined`` only cannot tell the twin; ``y`` is heavy there."""
    other = twin(stream, examined, y)
    heavy = segments.histogram(other).where((F.col("item") == F.lit(y)) & (F.col("freq") >= float(phi) * m)).agg((F.count(F.lit(1)) > 0).alias("y_is_heavy"))
    told = method(other.where(examined)).where(F.col("item") == F.lit(y)).agg((F.count(F.lit(1)) > 0).alias("y_is_reported"))
    return heavy.crossJoin(F.broadcast(told))
