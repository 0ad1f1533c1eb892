"""Dense positions, minibatches, windows and ranks, without any global window function."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import materialize

#: Positions that one task ranks at a time.
CHUNK = 1 << 20


def assign(df: DataFrame, order_by: list, after: Callable[[DataFrame], DataFrame] | None = None, start: int = 0) -> DataFrame:
    """``df`` with ``pos``, the 1-based dense position under the total order ``order_by``.

    Rows are range-partitioned and sorted; ``after`` may then expand rows in place (it must keep their order,
    as explode does).  The sorted rows are written once, since range bounds come from a sample and two
    evaluations could cut differently; each partition's rows are numbered as they are written, and the
    partitions' offsets (one row each) are broadcast to the reread table.  ``start`` is the last position taken
    before this table.
    """
    spark = df.sparkSession
    # No partition count is given, so small inputs are coalesced at run time.
    ranged = df.repartitionByRange(*order_by).sortWithinPartitions(*order_by)
    ranged = after(ranged) if after else ranged
    at = F.monotonically_increasing_id()
    written, _ = materialize(ranged.withColumn("_at", at), "positions")
    part = F.shiftright("_at", 33)
    counts = written.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("n")).collect()
    offsets, taken = [], start
    for row in sorted(counts):
        offsets.append((row["_part"], taken))
        taken += row["n"]
    table = spark.createDataFrame(offsets, "_part long, _offset long")  # one row a partition
    numbered = written.withColumn("_part", part).join(F.broadcast(table), "_part")
    return numbered.withColumn("pos", F.col("_offset") + F.col("_at").bitwiseAND((1 << 33) - 1) + 1).drop("_part", "_offset", "_at")


def minibatches(df: DataFrame, mu: int) -> DataFrame:
    """``batch_id`` of each position when the stream arrives ``mu`` items at a time."""
    return df.withColumn("batch_id", F.expr(f"(pos - 1) div {int(mu)}"))


def last_n(df: DataFrame, n: int, t: int) -> DataFrame:
    """The newest ``n`` items of the prefix that ends at position ``t``."""
    return df.where(F.col("pos").between(t - n + 1, t))


def length(df: DataFrame) -> int:
    """The last position."""
    return df.agg(F.max("pos")).first()[0] or 0


def rank(df: DataFrame, keys: list[str], chunk: int = CHUNK) -> DataFrame:
    """``rank`` of each row among the rows of its key by ``pos``.

    Ranks are local to (key, chunk of positions); the counts of a key's chunks are summed up to offsets.  So
    neither a very common key nor a long stream is sorted in one task.
    """
    cut = df.withColumn("_chunk", F.expr(f"(pos - 1) div {int(chunk)}"))
    local = Window.partitionBy(*keys, "_chunk").orderBy("pos")
    counts = cut.groupBy(*keys, "_chunk").agg(F.count(F.lit(1)).alias("_n"))
    if keys:
        before = Window.partitionBy(*keys).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
        offsets = counts.withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0)))
    else:
        # Summed in runs of chunks; the runs, a thousandth of a millionth of the rows, in one list.
        runs = counts.withColumn("_run", F.expr("_chunk div 1024"))
        inside = Window.partitionBy("_run").orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
        listed = runs.groupBy("_run").agg(F.sum("_n").alias("_n")).agg(F.sort_array(F.collect_list(F.struct("_run", "_n"))).alias("l"))
        summed = F.transform(F.col("l"), lambda x, i: F.struct(x["_run"].alias("_run"), F.aggregate(F.slice(F.col("l"), F.lit(1), i), F.lit(0).cast("long"), lambda a, y: a + y["_n"]).alias("_start")))
        starts = listed.select(F.inline(summed))
        offsets = runs.withColumn("_inner", F.coalesce(F.sum("_n").over(inside), F.lit(0))).join(F.broadcast(starts), "_run").withColumn("_before", F.col("_start") + F.col("_inner"))
    same = [F.col("a." + k).eqNullSafe(F.col("b." + k)) for k in [*keys, "_chunk"]]
    joined = cut.withColumn("_local", F.row_number().over(local)).alias("a").join(offsets.select(*keys, "_chunk", "_before").alias("b"), same)
    own = [F.col("a." + c).alias(c) for c in df.columns if c != "rank"]
    return joined.select(*own, (F.col("_before") + F.col("_local")).alias("rank"))


def kth_largest(df: DataFrame, value: Column | str, k: int, name: str = "phi") -> DataFrame:
    """One row: the ``k``-th largest value, 0 where there are fewer.

    Values are first counted by value; a summary of S rows plus a batch of m items has at most
    S + sqrt(2 m) different counts, so the list that one task walks stays short.
    """
    seen = df.groupBy((F.col(value) if isinstance(value, str) else value).cast("long").alias("v")).agg(F.count(F.lit(1)).alias("c"))
    ordered = F.sort_array(F.collect_list(F.struct("v", "c")), asc=False)
    start = F.struct(F.lit(k).cast("long").alias("left"), F.lit(0).cast("long").alias("found"))

    def step(acc, x):
        hit = (acc["left"] > 0) & (acc["left"] - x["c"] <= 0)
        return F.struct((acc["left"] - x["c"]).alias("left"), F.when(hit, x["v"]).otherwise(acc["found"]).alias("found"))

    return seen.agg(ordered.alias("o")).select(F.aggregate("o", start, step)["found"].alias(name))


def kth_largest_by_sort(df: DataFrame, value: str, k: int, name: str = "phi") -> DataFrame:
    """The same for small ``k``, by Spark's top-k operator."""
    top = df.select(F.col(value).cast("long").alias("v")).orderBy(F.desc("v")).limit(k)
    return top.agg(F.when(F.count(F.lit(1)) == k, F.min("v")).otherwise(F.lit(0)).alias(name))


def int_sort(df: DataFrame, key: str) -> DataFrame:
    """Rows in order of an integer key: a range exchange, then a radix sort in each partition."""
    return df.orderBy(key)
