"""A count-min sketch as a sparse table of cells, and dyadic sketches for ranges, quantiles and hitters."""

from __future__ import annotations

from math import ceil, e, log

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hashes
from ..session import materialize
from . import segments


def dims(eps: float, delta: float) -> tuple[int, int]:
    """Rows and columns for an overestimate of at most eps m with probability 1 - delta."""
    if not (0 < eps < 1 and 0 < delta < 1):
        raise ValueError("eps and delta must lie between 0 and 1")
    return ceil(log(1 / delta)), ceil(e / eps)


class CountMin:
    """Sketch of a stream of items; the state ``(row, col, cnt)`` has at most d * w rows."""

    def __init__(self, eps: float, delta: float, seed: int = 1):
        self.d, self.w = dims(eps, delta)
        self.eps, self.seed, self.m = eps, seed, 0
        self.family = hashes.family(self.d, seed)
        self.state: DataFrame | None = None
        self.path: str | None = None

    def places(self, df: DataFrame, item: str = "item") -> DataFrame:
        """``df`` with one row for each sketch row, and the item's ``col`` there."""
        key = hashes.key_of(F.col(item), df.schema[item].dataType.simpleString())
        cells = F.array(*[F.struct(F.lit(i).alias("row"), hashes.column_of(F.col("_key"), c, self.w).alias("col")) for i, c in enumerate(self.family)])
        return df.withColumn("_key", key).select(*df.columns, F.inline(cells))

    def cells(self, df: DataFrame, item: str = "item") -> DataFrame:
        """The sketch of one table: items are counted before they are spread over the rows."""
        hist = segments.histogram(df, item)
        return self.places(hist).groupBy("row", "col").agg(F.sum("freq").alias("cnt"))

    def process(self, batch: DataFrame, mu: int | None = None, item: str = "item") -> None:
        fresh = self.cells(batch, item)
        self.m += batch.count() if mu is None else mu
        self.state, path = materialize(fresh if self.state is None else merge(self.state, fresh), "sketch", [self.path] if self.path else [])
        self.path = path

    def point(self, items: DataFrame, cells: DataFrame | None = None, item: str = "item") -> DataFrame:
        """``(item, est)``: the least of the item's cells, never below the truth.

        The cells are broadcast: eps and delta bound their number.
        """
        cells = self.state if cells is None else cells
        asked = self.places(items.select(F.col(item).alias("item")).distinct())
        met = asked.join(F.broadcast(cells), ["row", "col"], "left")
        return met.groupBy("item").agg(F.min(F.coalesce("cnt", F.lit(0))).alias("est"))


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """The sketch of both streams, for sketches of equal size and seed."""
    keys = [c for c in a.columns if c != "cnt"]
    return a.unionByName(b).groupBy(*keys).agg(F.sum("cnt").alias("cnt"))


class Dyadic:
    """One sketch for each level of binary intervals over 0..2**bits - 1."""

    def __init__(self, bits: int, eps: float, delta: float, seed: int = 1):
        self.bits, self.sketch = bits, CountMin(eps, delta, seed)

    def cells(self, df: DataFrame, value: str) -> DataFrame:
        """``(level, row, col, cnt)``; level l counts intervals of 2**l values."""
        hist = df.groupBy(F.col(value).cast("long").alias("v")).agg(F.count(F.lit(1)).alias("freq"))
        nodes = hist.select("freq", F.explode(F.sequence(F.lit(0), F.lit(self.bits))).alias("level"), "v")
        nodes = nodes.groupBy("level", F.expr("shiftright(v, level)").alias("node")).agg(F.sum("freq").alias("freq"))
        return self.sketch.places(nodes, "node").groupBy("level", "row", "col").agg(F.sum("freq").alias("cnt"))

    def cover(self, low: int, high: int) -> list[tuple[int, int]]:
        """The at most 2 * bits intervals ``(level, node)`` that make up low..high."""
        out, level = [], 0
        low, high = max(low, 0), min(high, (1 << self.bits) - 1)
        while low <= high:
            if low & 1:
                out.append((level, low))
                low += 1
            if not high & 1:
                out.append((level, high))
                high -= 1
            low, high, level = low >> 1, high >> 1, level + 1
        return out

    def nodes(self, cells: DataFrame, nodes: DataFrame) -> DataFrame:
        """``nodes`` (level, node, ...) with ``est``; cells are broadcast, their number being bounded."""
        met = self.sketch.places(nodes, "node").join(F.broadcast(cells), ["level", "row", "col"], "left")
        return met.groupBy(*nodes.columns).agg(F.min(F.coalesce("cnt", F.lit(0))).alias("est"))

    def range(self, cells: DataFrame, ranges: list[tuple[int, int]]) -> DataFrame:
        """``(lo, hi, est)``: how many values lie in each range, never too few."""
        rows = [(low, high, level, node) for low, high in ranges for level, node in self.cover(low, high)]
        asked = cells.sparkSession.createDataFrame(rows, "lo long, hi long, level int, node long")
        return self.nodes(cells, asked).groupBy("lo", "hi").agg(F.sum("est").alias("est"))

    def _collected(self, cells: DataFrame) -> dict:
        """All cells, at most (bits + 1) * d * w of them."""
        return {(r["level"], r["row"], r["col"]): r["cnt"] for r in cells.collect()}

    def _estimate(self, known: dict, level: int, node: int) -> int:
        p = hashes.PRIME
        return min(known.get((level, i, ((a1 * (node >> 30) % p + a2 * (node & ((1 << 30) - 1)) % p + b) % p) % self.sketch.w), 0) for i, (a1, a2, b) in enumerate(self.sketch.family))

    def quantiles(self, cells: DataFrame, m: int, fractions: list[float]) -> DataFrame:
        """``(q, value)``: the value at which the running count reaches q * m, by one descent each."""
        known, out = self._collected(cells), []
        for q in fractions:
            left, node = max(1, ceil(q * m)), 0
            for level in range(self.bits - 1, -1, -1):
                node *= 2
                below = self._estimate(known, level, node)
                if below < left:
                    left, node = left - below, node + 1
            out.append((float(q), node))
        return cells.sparkSession.createDataFrame(out, "q double, value long")

    def hitters(self, cells: DataFrame, m: int, phi: float) -> DataFrame:
        """``(item, est)`` of values whose estimate is at least phi * m, found from the top down."""
        known = self._collected(cells)
        front = [0]
        for level in range(self.bits - 1, -1, -1):
            front = [c for v in front for c in (2 * v, 2 * v + 1) if self._estimate(known, level, c) >= phi * m]
        return cells.sparkSession.createDataFrame([(v, self._estimate(known, 0, v)) for v in front], "item long, est long")


def heavy_from_histogram(sketch: CountMin, df: DataFrame, phi: float, m: int) -> DataFrame:
    """Hitters with the items of a histogram as candidates."""
    est = sketch.point(df, sketch.cells(df))
    return est.where(F.col("est") >= phi * m)


def builtin(df: DataFrame, item: str, eps: float, delta: float, seed: int) -> DataFrame:
    """Spark's own sketch of the column, as bytes."""
    return df.agg(F.count_min_sketch(F.col(item), F.lit(eps), F.lit(1 - delta), F.lit(seed)).alias("sketch"))


