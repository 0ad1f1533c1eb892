"""Item frequencies and heavy hitters over the whole stream, and over a sliding window in three versions."""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction
from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import snapshots
from ..plans import ordinal
from ..session import discard, materialize
from . import counters, segments


def check_eps(eps, phi=None) -> None:
    if not 0 < eps < 1:
        raise ValueError("eps must lie between 0 and 1")
    if phi is not None and not eps < phi < 1:
        raise ValueError("phi must lie between eps and 1")


# ---- whole stream -----------------------------------------------------------------------------------


def augment(state: DataFrame | None, hist: DataFrame, size: int) -> DataFrame:
    """At most ``size`` items ``(item, est)`` after adding a histogram ``(item, freq)`` to a summary.

    The summary joins the histogram's rows before they are summed, so both cost one shuffle.  The cut-off is
    the (size + 1)-th largest total: it goes off every item, and items at or below it leave, so each unit of
    error is paid by size + 1 different items.
    """
    added = hist.select("item", F.col("freq").alias("v"))
    both = added if state is None else added.unionByName(state.select("item", F.col("est").alias("v")))
    totals = both.groupBy("item").agg(F.sum("v").alias("v"))
    phi = ordinal.kth_largest(totals, "v", size + 1)
    return totals.crossJoin(F.broadcast(phi)).where("v > phi").select("item", (F.col("v") - F.col("phi")).alias("est"))


def summary_size(eps) -> int:
    return ceil(1 / Fraction(str(eps)))


def summarize(df: DataFrame, eps, item: str = "item", null_as_item: bool = True) -> DataFrame:
    """The summary of one table: every estimate in [f - eps m, f]."""
    check_eps(eps)
    return augment(None, segments.histogram(df, item, null_as_item), summary_size(eps))


class InfiniteFrequency:
    """Frequencies over the whole stream, a minibatch at a time; state is at most 1/eps rows.

    Null is an item unless ``null_as_item`` is False; its occurrences count as positions either way.  Before the
    first minibatch, and after empty ones alone, there are no estimates; ``kind`` is the type that items then have.
    """

    def __init__(self, eps, kind: str = "string", null_as_item: bool = True):
        check_eps(eps)
        self.size, self.m, self.path, self.null_as_item = summary_size(eps), 0, None, null_as_item
        self.state: DataFrame = SparkSession.active().createDataFrame([], f"item {kind}, est long")

    def process(self, batch: DataFrame, mu: int | None = None, item: str = "item") -> None:
        mu = batch.count() if mu is None else mu
        state = self.state if self.path else None
        self.state, path = materialize(augment(state, segments.histogram(batch, item, self.null_as_item), self.size), "summary", [self.path] if self.path else [])
        self.m, self.path = self.m + mu, path

    def estimates(self) -> DataFrame:
        return self.state.withColumn("as_of_pos", F.lit(self.m).cast("long"))


def estimate(state: DataFrame, items: DataFrame) -> DataFrame:
    """``(item, est)`` of the asked items; 0 for items without an entry."""
    met = items.select("item").join(state.select(F.col("item").alias("_i"), "est"), F.col("item").eqNullSafe(F.col("_i")), "left")
    return met.select("item", F.coalesce("est", F.lit(0)).alias("est"))


def hitters(state: DataFrame, phi, eps, m: int) -> DataFrame:
    """Every item with at least phi m occurrences and none with at most (phi - eps) m."""
    check_eps(eps, phi)
    bar = (Fraction(str(phi)) - Fraction(str(eps))) * m
    return state.where(F.col("est") * bar.denominator > F.lit(bar.numerator)).withColumn("as_of_pos", F.lit(m).cast("long"))


# ---- sliding window ---------------------------------------------------------------------------------


def prune_cut(state: DataFrame, size: int) -> DataFrame:
    """The cut-off over the values of a state."""
    return ordinal.kth_largest(state, snapshots.value(F.col("q"), F.col("carry"), F.col("gamma")), size + 1)


def prune(state: DataFrame, size: int) -> DataFrame:
    """At most ``size`` counters, each lowered by the cut-off."""
    shown = state.crossJoin(F.broadcast(prune_cut(state, size)))
    over = snapshots.value(F.col("q"), F.col("carry"), F.col("gamma")) > F.col("phi")
    return counters.decrement(shown.where(over), F.col("phi")).drop("phi")


def predict(state: DataFrame | None, hist: DataFrame, gamma: int, n: int, t: int, mu: int, size: int) -> tuple[DataFrame, DataFrame]:
    """Who survives pruning, before any segment is built: ``(item, value)`` of survivors, and the cut-off.

    An item's value after the batch is its value in the window shorter by ``mu`` plus its count in the batch.
    """
    added = hist.select("item", F.col("freq").alias("v"))
    if state is not None:
        q = snapshots.shrink(F.col("q"), F.col("gamma"), F.col("t"), F.col("n"), mu)
        old = state.select("item", snapshots.value(q, F.col("carry"), F.col("gamma")).alias("v"), "last_pos")
        marked = added.select("item", "v", F.lit(t + mu).cast("long").alias("last_pos")).unionByName(old)
        totals = marked.groupBy("item").agg(F.sum("v").alias("v"), F.max("last_pos").alias("last_pos"))
        totals = totals.where(F.col("last_pos") > t + mu - n).select("item", "v")
    else:
        totals = added
    phi = ordinal.kth_largest(totals, "v", size + 1)
    return totals.crossJoin(F.broadcast(phi)).where("v > phi").select("item", F.col("v").alias("value")), phi


#: Survivors are joined by broadcast up to this many, beyond by a shuffle.
BROADCAST_SURVIVORS = 1_000_000


def sift(batch: DataFrame, survivors: DataFrame, size: int) -> DataFrame:
    """``(item, pos)`` of the survivors only; all else leaves before any shuffle.

    There are at most ``size`` survivors by construction, which is the bound that the broadcast rests on.
    """
    return _only(batch.select("item", "pos"), survivors.select("item"), size)


def _only(df: DataFrame, few: DataFrame, size: int) -> DataFrame:
    """Rows of ``df`` with an item of ``few`` (at most ``size`` rows), and what else ``few`` says of it; null is an item."""
    few = few.withColumnRenamed("item", "_i")
    met = df.alias("d").join(F.broadcast(few) if size <= BROADCAST_SURVIVORS else few, F.col("d.item").eqNullSafe(F.col("_i")))
    return met.drop("_i")


class Sliding:
    """Shared parts of the three versions: estimates in [f - eps n, f] over the last ``n`` items.

    Null is an item unless ``null_as_item`` is False; its occurrences count as positions either way.  Where ``noting``
    is set, ``work`` holds of each minibatch its items, those that were ranked by item, and the counters and words kept.
    """

    def __init__(self, spark: SparkSession, eps, n: int, kind: str = "string", null_as_item: bool = True):
        check_eps(eps)
        self.spark, self.eps, self.n, self.t, self.null_as_item = spark, Fraction(str(eps)), n, 0, null_as_item
        self.kind, self.noting, self.work = kind, False, []
        self.state: DataFrame | None = None
        self.path: str | None = None
        self._shape()

    def _shape(self) -> None:
        self.size, self.gamma = ceil(8 / self.eps), counters.block_length(self.eps * self.n / 4)

    def _keep(self, state: DataFrame, mu: int, ranked: Callable[[], int]) -> None:
        self.state, path = materialize(state, "sliding", [self.path] if self.path else [])
        self.t, self.path = self.t + mu, path
        if self.noting:
            kept = self.state.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("q") + 7), F.lit(0))).first()
            self.work.append({"items": mu, "ranked": ranked(), "counters": kept[0], "words": kept[1]})

    def _with_new(self, items: DataFrame) -> DataFrame:
        """Counters of ``items``: known ones as they are, others empty from now on."""
        fresh = items.select("item", F.lit(self.gamma).cast("long").alias("gamma"), F.lit(None).cast("long").alias("cap"))
        empty = counters.new_state(fresh, self.n, self.t)
        if self.state is None:
            return empty
        known = self.state
        unseen = empty.alias("e").join(known.select(F.col("item").alias("_i")), F.col("e.item").eqNullSafe(F.col("_i")), "left_anti")
        return known.unionByName(unseen)

    def _alive(self, state: DataFrame) -> DataFrame:
        """Without counters whose last 1 has left the window."""
        return state.where(F.col("last_pos") > F.col("t") - F.col("n"))

    def process(self, batch: DataFrame, mu: int) -> None:
        """Take in the next ``mu`` items, given as (item, pos)."""
        batch = batch.select("item", "pos")
        batch = batch if self.null_as_item else batch.where(F.col("item").isNotNull())
        if not mu:
            return
        if mu >= self.n:
            # Only the last n items can matter: start anew with them.
            self.state = None
            skipped = mu - self.n
            self.t += skipped
            batch, mu = batch.where(F.col("pos") > self.t), self.n
        self._process(batch, mu)

    def estimates(self) -> DataFrame:
        if self.state is None:
            return self.spark.createDataFrame([], f"item {self.kind}, est long, as_of_pos long")
        est = snapshots.estimate(F.col("q"), F.col("carry"), F.col("gamma"))
        return self.state.select("item", est.alias("est"), F.lit(self.t).cast("long").alias("as_of_pos"))

    def hitters(self, phi) -> DataFrame:
        """As for the whole stream with the window's length; a young window counts its own length for phi."""
        check_eps(self.eps, phi)
        bar = Fraction(str(phi)) * min(self.n, self.t) - self.eps * self.n
        return self.estimates().where(F.col("est") * bar.denominator > F.lit(bar.numerator))


class SlidingBasic(Sliding):
    """Version 1: a counter for every item seen in the window; counters of absent items wait.

    State may reach the window's length, so it is offered for comparison.
    """

    def _shape(self) -> None:
        size = ceil(1 / self.eps)
        self.size, self.gamma = size, counters.block_length(Fraction(self.n, size))

    def _process(self, batch: DataFrame, mu: int) -> None:
        ranked, counted = counters.batch_ones(batch, ["item"])
        state = counters.advance(self._with_new(counted.select("item")), ranked, counted, ["item"], ["item"], mu)
        self._keep(self._alive(state), mu, lambda: mu)


class SlidingBounded(Sliding):
    """Version 2: after each batch, prune to ceil(8 / eps) counters."""

    def _process(self, batch: DataFrame, mu: int) -> None:
        ranked, counted = counters.batch_ones(batch, ["item"])
        state = counters.advance(self._with_new(counted.select("item")), ranked, counted, ["item"], ["item"], mu)
        self._keep(prune(self._alive(state), self.size), mu, lambda: mu)


class SlidingEfficient(Sliding):
    """Version 3: predict the survivors, sift the batch for them, and advance only their counters."""

    def _process(self, batch: DataFrame, mu: int) -> None:
        hist = segments.histogram(batch)
        survivors, phi = predict(self.state, hist, self.gamma, self.n, self.t, mu, self.size)
        survivors, cut_path = materialize(survivors.crossJoin(F.broadcast(phi)), "survivors")
        # Ranks, chunk counts and totals all read the sifted rows: written once, not sifted three times.
        sifted, sifted_path = materialize(sift(batch, survivors, self.size), "sifted")
        ranked, counted = counters.batch_ones(sifted, ["item"])
        known = _only(self._with_new(survivors.select("item")), survivors.select("item"), self.size)
        moved = counters.advance(known, ranked, counted, ["item"], ["item"], mu)
        lowered = counters.decrement(_only(moved, survivors.select("item", "phi"), self.size), F.col("phi")).drop("phi")
        self._keep(lowered, mu, sifted.count)
        discard(self.spark, cut_path)
        discard(self.spark, sifted_path)


def run(method: Sliding, stream: DataFrame, mu: int, t: int | None = None) -> Sliding:
    """Feed a stored stream (item, pos) to a method, ``mu`` items at a time."""
    t = ordinal.length(stream) if t is None else t
    method.kind = stream.schema["item"].dataType.simpleString()
    for start in range(0, t, max(1, mu)):
        stop = min(start + mu, t)
        method.process(stream.where(F.col("pos").between(start + 1, stop)), stop - start)
    return method


def compare(estimates: DataFrame, exact: DataFrame) -> DataFrame:
    """``(item, f, est)`` for every item of either side; 0 where a side has none."""
    met = exact.alias("x").join(estimates.select(F.col("item").alias("_i"), "est", F.lit(True).alias("_told")), F.col("x.item").eqNullSafe(F.col("_i")), "full")
    item = F.when(F.col("freq").isNotNull(), F.col("x.item")).otherwise(F.col("_i"))
    return met.select(item.alias("item"), F.coalesce("freq", F.lit(0)).alias("f"), F.coalesce("est", F.lit(0)).alias("est"))


def bound(estimates: DataFrame, exact: DataFrame, slack: Column) -> DataFrame:
    """``(item, f, lower_ok, upper_ok)`` for every exact item: est <= f and est >= f - slack."""
    met = exact.alias("x").join(estimates.select(F.col("item").alias("_i"), "est"), F.col("x.item").eqNullSafe(F.col("_i")), "left")
    est = F.coalesce("est", F.lit(0))
    return met.select(F.col("x.item").alias("item"), F.col("freq").alias("f"), (est >= F.col("freq") - slack).alias("lower_ok"), (est <= F.col("freq")).alias("upper_ok"))
