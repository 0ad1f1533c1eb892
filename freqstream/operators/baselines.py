"""What the methods are compared with: exact answers, sequential algorithms, independent summaries.

Sequential algorithms read one ordered stream in one task (``one_task``) and exist for fixtures and
comparison, never for scale.
"""

from __future__ import annotations

from collections import Counter, deque
from collections.abc import Callable, Iterable, Iterator
from fractions import Fraction
from math import ceil

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import _parse_datatype_string

from ..functions import hashes
from ..plans import ordinal
from . import counters, frequencies, segments

# ---- exact ------------------------------------------------------------------------------------------


def exact_count(stream: DataFrame, bit: Column, n: int | None = None, t: int | None = None) -> DataFrame:
    return segments.norm0(_window(stream, n, t), bit)


def exact_sum(stream: DataFrame, value: str, n: int | None = None, t: int | None = None) -> DataFrame:
    return _window(stream, n, t).agg(F.coalesce(F.sum(F.col(value).cast("long")), F.lit(0)).alias("total"))


def exact_frequency(stream: DataFrame, n: int | None = None, t: int | None = None) -> DataFrame:
    return segments.histogram(_window(stream, n, t))


def exact_hitters(stream: DataFrame, phi, m: int, n: int | None = None, t: int | None = None) -> DataFrame:
    bar = Fraction(str(phi)) * m
    return exact_frequency(stream, n, t).where(F.col("freq") * bar.denominator >= F.lit(bar.numerator))


def _window(stream: DataFrame, n: int | None, t: int | None) -> DataFrame:
    if n is None:
        return stream if t is None else stream.where(F.col("pos") <= t)
    return ordinal.last_n(stream, n, ordinal.length(stream) if t is None else t)


def exact_sum_at_each(stream: DataFrame, value: str, n: int, by: list[str]) -> DataFrame:
    """The sum of the last ``n`` rows of each group at every row."""
    frame = Window.partitionBy(*by).orderBy("pos").rowsBetween(-(n - 1), 0)
    return stream.withColumn("last_sum", F.sum(value).over(frame))


# ---- one ordered task -------------------------------------------------------------------------------


def one_task(stream: DataFrame, columns: list[str], work: Callable[[Iterator[tuple]], Iterable[tuple]], schema: str) -> DataFrame:
    """Feed all rows in order of ``pos`` to one Python function."""
    made = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (row for b in batches for row in zip(*(b.column(c).to_pylist() for c in columns), strict=True))
        yield pa.RecordBatch.from_pylist([dict(zip(made.names, r, strict=True)) for r in work(rows)], made)

    ordered = stream.select("pos", *[c for c in columns if c != "pos"]).repartition(1).sortWithinPartitions("pos")
    return ordered.mapInArrow(run, schema)


def misra_gries(items: Iterable, size: int) -> dict:
    """One item at a time: count, or take one off every counter when all ``size`` are taken."""
    held: dict = {}
    for x in items:
        if x in held:
            held[x] += 1
        elif len(held) < size:
            held[x] = 1
        else:
            held = {k: v - 1 for k, v in held.items() if v > 1}
    return held


def mg_sequential(stream: DataFrame, size: int) -> DataFrame:
    kind = stream.schema["item"].dataType.simpleString()
    return one_task(stream, ["item"], lambda rows: misra_gries((r[0] for r in rows), size).items(), f"item {kind}, est long")


def sampling_counter(ones: Iterable[int], gamma: int, n: int, t: int) -> tuple[list[int], int]:
    """Deterministic sampling, one position at a time: blocks in the window and carry."""
    q: deque[int] = deque()
    carry = 0
    for pos in ones:
        carry += 1
        if carry == gamma:
            q.append((pos - 1) // gamma + 1)
            carry = 0
        while q and q[0] * gamma < pos - n + 1:
            q.popleft()
    while q and q[0] * gamma < t - n + 1:
        q.popleft()
    return list(q), carry


def sampling_counter_seq(ones: DataFrame, gamma: int, n: int, t: int) -> DataFrame:
    def work(rows):
        q, carry = sampling_counter((r[0] for r in rows), gamma, n, t)
        return [(q, carry, gamma * len(q) + carry)]

    return one_task(ones.where(F.col("pos") <= t), ["pos"], work, "q array<long>, carry long, value long")


class SlidingSummary:
    """Windowed frequencies one item at a time, with at most ``size`` sampling counters.

    An item with a counter, or room for one, is counted; otherwise every counter gives up its newest 1, as the
    whole-stream summary does, and counters without any left go.  Blocks that the window has left expire with the
    front of one queue of all blocks, so an item costs a constant but for what others paid in.
    """

    def __init__(self, eps, n: int):
        eps = Fraction(str(eps))
        self.size, self.gamma, self.n, self.t = ceil(8 / eps), counters.block_length(eps * n / 4), n, 0
        self.blocks: dict = {}
        self.carry: dict = {}
        self.ends: deque = deque()
        self.most = 0

    def add(self, item, pos: int) -> None:
        self.expire(pos)
        if item not in self.carry and len(self.carry) >= self.size:
            for other in list(self.carry):
                self._give_up(other)
            return
        self.carry[item] = self.carry.get(item, 0) + 1
        self.blocks.setdefault(item, deque())
        if self.carry[item] == self.gamma:
            block = (pos - 1) // self.gamma + 1
            self.blocks[item].append(block)
            self.ends.append((block, item))
            self.carry[item] = 0
        self.most = max(self.most, len(self.carry))

    def _give_up(self, item) -> None:
        if not self.carry[item]:
            self.blocks[item].pop()
            self.carry[item] = self.gamma
        self.carry[item] -= 1
        self._drop_if_empty(item)

    def _drop_if_empty(self, item) -> None:
        if not self.carry[item] and not self.blocks[item]:
            del self.carry[item], self.blocks[item]

    def expire(self, t: int) -> None:
        """Blocks that end before the window; those given up since are no longer held."""
        self.t = t
        while self.ends and self.ends[0][0] * self.gamma < t - self.n + 1:
            block, item = self.ends.popleft()
            if item in self.blocks and self.blocks[item] and self.blocks[item][0] == block:
                self.blocks[item].popleft()
                self._drop_if_empty(item)

    def estimates(self) -> list[tuple]:
        return [(x, max(0, self.gamma * len(self.blocks[x]) + c - 2 * (self.gamma - 1))) for x, c in self.carry.items()]


def sliding_seq(stream: DataFrame, eps, n: int, t: int) -> DataFrame:
    """Windowed frequencies by ``SlidingSummary``."""

    def work(rows):
        own = SlidingSummary(eps, n)
        for item, pos in rows:
            own.add(item, pos)
        own.expire(t)
        return own.estimates()

    kind = stream.schema["item"].dataType.simpleString()
    return one_task(stream.where(F.col("pos") <= t), ["item", "pos"], work, f"item {kind}, est long")


class ExponentialHistogram:
    """Buckets of doubling size, at most k + 1 of a size; the oldest is counted by half."""

    def __init__(self, eps, n: int):
        self.k, self.n, self.t = ceil(1 / Fraction(str(eps)) / 2) + 1, n, 0
        self.buckets: deque[list[int]] = deque()  # newest first: [time of the newest 1, size]

    def add(self, pos: int) -> None:
        self.buckets.appendleft([pos, 1])
        size, at = 1, 0
        while True:
            run = [i for i in range(at, len(self.buckets)) if self.buckets[i][1] == size]
            if len(run) <= self.k + 1:
                break
            older, old = run[-2], run[-1]
            self.buckets[older][1] *= 2
            del self.buckets[old]
            size, at = 2 * size, older

    def expire(self, t: int) -> None:
        self.t = t
        while self.buckets and self.buckets[-1][0] <= t - self.n:
            self.buckets.pop()

    def estimate(self) -> int:
        if not self.buckets:
            return 0
        total = sum(b[1] for b in self.buckets)
        return total - self.buckets[-1][1] // 2


def exp_histogram(stream: DataFrame, bit: Column, n: int, eps, t: int) -> DataFrame:
    def work(rows):
        own = ExponentialHistogram(eps, n)
        for (pos,) in rows:
            own.expire(pos)
            own.add(pos)
        own.expire(t)
        return [(own.estimate(), len(own.buckets))]

    return one_task(segments.compact(stream, bit), ["pos"], work, "est long, buckets long")


class Wave:
    """A deterministic wave: level l keeps the newest 1s whose rank is a multiple of 2**l.

    A value v counts as v ones at one position; a level notes the last multiple that it crosses.
    """

    def __init__(self, eps, n: int, bound: int = 1):
        self.cap = ceil(2 / Fraction(str(eps))) + 1
        self.n, self.total, self.t = n, 0, 0
        top = max(1, (n * bound).bit_length())
        self.levels = [deque(maxlen=self.cap + 1) for _ in range(top + 1)]

    def add(self, pos: int, v: int = 1) -> None:
        before, self.total = self.total, self.total + v
        for level, kept in enumerate(self.levels):
            step = 1 << level
            if self.total // step > before // step:
                kept.append((pos, self.total // step * step, self.total))

    def estimate(self, t: int) -> int:
        """Total since the newest noted rank outside the window, on the finest level that still has one."""
        first = t - self.n + 1
        for level, kept in enumerate(self.levels):
            outside = [e for e in kept if e[0] < first]
            if outside or len(kept) <= self.cap or level == len(self.levels) - 1:
                after = max((e[1] for e in outside), default=0)
                return self.total - after
        return self.total


def wave_count(stream: DataFrame, bit: Column, n: int, eps, t: int) -> DataFrame:
    def work(rows):
        own = Wave(eps, n)
        for (pos,) in rows:
            own.add(pos)
        return [(own.estimate(t), sum(map(len, own.levels)))]

    return one_task(segments.compact(stream, bit), ["pos"], work, "est long, entries long")


def wave_sum(stream: DataFrame, value: str, n: int, eps, bound: int, t: int) -> DataFrame:
    def work(rows):
        own = Wave(eps, n, bound)
        for pos, v in rows:
            if v:
                own.add(pos, v)
        return [(own.estimate(t), sum(map(len, own.levels)))]

    typed = stream.select("pos", F.col(value).cast("long").alias("_v"))
    return one_task(typed, ["pos", "_v"], work, "est long, entries long")


def cms_sequential(stream: DataFrame, d: int, w: int, seed: int) -> DataFrame:
    """Cells by one update per item and row."""
    family, p = hashes.family(d, seed), hashes.PRIME

    def work(rows):
        cells: Counter = Counter()
        for (x,) in rows:
            for i, (a1, a2, b) in enumerate(family):
                cells[i, ((a1 * (x >> 30) % p + a2 * (x & ((1 << 30) - 1)) % p + b) % p) % w] += 1
        return [(i, c, v) for (i, c), v in cells.items()]

    keyed = stream.select("pos", hashes.key_of(F.col("item"), stream.schema["item"].dataType.simpleString()).alias("_x"))
    return one_task(keyed, ["_x"], work, "row int, col long, cnt long")


# ---- independent summaries --------------------------------------------------------------------------


def independent(stream: DataFrame, size: int, p: int, t: int) -> DataFrame:
    """``(part, item, est)``: one summary for each of ``p`` runs of positions, as separate processors hold."""
    schema = f"part int, item {stream.schema['item'].dataType.simpleString()}, est long"
    made = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, dict] = {}
        for b in batches:
            for part, item in zip(b.column("part").to_pylist(), b.column("item").to_pylist(), strict=True):
                own = held.setdefault(part, {})
                if item in own:
                    own[item] += 1
                elif len(own) < size:
                    own[item] = 1
                else:
                    held[part] = {k: v - 1 for k, v in own.items() if v > 1}
        rows = [{"part": q, "item": k, "est": v} for q, own in held.items() for k, v in own.items()]
        yield pa.RecordBatch.from_pylist(rows, made)

    cut = stream.select("item", "pos", F.expr(f"cast((pos - 1) * {p} div {max(1, t)} as int)").alias("part"))
    return cut.repartition(p, "part").sortWithinPartitions("part", "pos").mapInArrow(run, schema)


def independent_of_histograms(stream: DataFrame, size: int, p: int, t: int) -> DataFrame:
    """``independent`` with each summary made from the histogram of its run, which all tasks share in counting."""
    cut = stream.select("item", F.expr(f"cast((pos - 1) * {p} div {max(1, t)} as int)").alias("part"))
    return _cut_back(cut.groupBy("part", "item").agg(F.count(F.lit(1)).alias("v")), size)


def _cut_back(totals: DataFrame, size: int) -> DataFrame:
    """At most ``size`` rows of each part of ``(part, item, v)``, less the next largest value."""
    own = Window.partitionBy("part")
    some = totals.withColumn("r", F.row_number().over(own.orderBy(F.desc("v"), "item"))).where(F.col("r") <= size + 1)
    met = some.withColumn("phi", F.coalesce(F.max(F.when(F.col("r") == size + 1, F.col("v"))).over(own), F.lit(0)))
    return met.where("v > phi").select("part", "item", (F.col("v") - F.col("phi")).alias("est"))


def merge_flat(summaries: DataFrame, size: int) -> DataFrame:
    """All summaries added and cut back at one node."""
    return frequencies.augment(None, summaries.select("item", F.col("est").alias("freq")), size)


def merge_rounds(summaries: DataFrame, size: int, p: int) -> list[DataFrame]:
    """The summaries ``(part, item, est)`` before each round of the tree, and at its root."""
    out = [summaries]
    while p > 1:
        p = (p + 1) // 2
        out.append(_cut_back(out[-1].groupBy(F.expr("part div 2").alias("part"), "item").agg(F.sum("est").alias("v")), size))
    return out


def merge_tree(summaries: DataFrame, size: int, p: int) -> DataFrame:
    """Pairs of summaries added and cut back, in rounds of halving."""
    return merge_rounds(summaries, size, p)[-1].select("item", "est")


def merge_cost(summaries: DataFrame, size: int, p: int) -> DataFrame:
    """One row: summaries' rows, rows that one node reads flat, rounds of the tree, and the rows that the busiest node of
    each round reads, one after the other."""
    rounds = merge_rounds(summaries, size, p)
    out = summaries.agg(F.lit(p).alias("p"), F.count(F.lit(1)).alias("rows_held"), F.count(F.lit(1)).alias("rows_flat"), F.lit(len(rounds) - 1).alias("rounds"))
    deep = None
    for before in rounds[:-1]:
        most = before.groupBy(F.expr("part div 2").alias("node")).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("n"))
        deep = most if deep is None else deep.unionByName(most)
    path = deep.agg(F.sum("n").alias("rows_on_path")) if deep is not None else summaries.agg(F.lit(0).cast("long").alias("rows_on_path"))
    return out.crossJoin(F.broadcast(path))


def sampled_hitters(stream: DataFrame, rate: float, phi: float, m: int, seed: int = 1) -> DataFrame:
    """Hitters of a random sample of positions, scaled up.

    Positions are drawn by a pairwise independent hash, which is what the variance of a count asks for.
    """
    base = 1_000_000
    drawn = hashes.column_of(F.col("pos"), hashes.family(1, seed)[0], base)
    taken = stream.where(drawn < int(rate * base))
    counted = segments.histogram(taken).select("item", (F.col("freq") / rate).cast("long").alias("est"))
    return counted.where(F.col("est") >= phi * m)


def single_counter(stream: DataFrame, bit: Column, lam, n: int, t: int) -> DataFrame:
    """One unbounded counter at one granularity, without a ladder."""
    gamma = counters.block_length(lam)
    return counters.carry_form(segments.compact(stream, bit), gamma, n, t).select("value", F.size("q").cast("long").alias("blocks"))
