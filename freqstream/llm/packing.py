"""Optimal length buckets and token-budget batches.

One aggregation gives the histogram of lengths: exact below ``2 * PER_OCTAVE``, above it ``PER_OCTAVE`` bins per
doubling, each with its count, sum and true maximum, so at most some ten thousand bins reach the driver whatever
the corpus.  Dynamic programming over the bins chooses at most ``k`` bucket boundaries that minimise the
padding (every item is padded to its bucket's upper length); the least cost of a bucket's start moves right with
its end, so each layer is solved by halving in bins x log(bins) steps.  The optimum is exact over boundaries at
bin maxima.  Raising any other boundary to the maximum of its bin lengthens it by less than one part in
``PER_OCTAVE``, so all padded lengths together are less than 1 / PER_OCTAVE above the optimum over all boundaries.

Inside a bucket, rows are dealt into shards of bounded size, ordered by length, and cut into batches of
``budget // upper`` items, so that no batch holds more than ``budget`` padded tokens unless a single item is longer
than that.  Rows of one id and length are alike: they are counted first and dealt out by their number, so neither
null ids nor repeated rows make a large shard.

Defined cases: null lengths count as 0; items of length 0 take part; an empty table gives an empty result;
equal rows are packed one by one; ties in length go by id.
"""

from __future__ import annotations

from math import ceil

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PER_OCTAVE = 1024
#: Items of a bucket that one task orders, and alike rows that one row stands for before they are dealt out.
SHARD, ALIKE = 20_000, 10_000


def length_bin(length: Column) -> Column:
    """A bin number that grows with the length; whole numbers throughout, so no rounding moves a boundary."""
    octave = F.greatest(F.length(F.bin(length)) - PER_OCTAVE.bit_length(), F.lit(0))
    return (octave * PER_OCTAVE + F.call_function("shiftright", length, octave)).cast("int")


def histogram(df: DataFrame, length: str) -> DataFrame:
    """``(bin, n, total, top)``: items, their summed and their largest length."""
    binned = df.groupBy(length_bin(F.col(length)).alias("bin"))
    return binned.agg(F.count(F.lit(1)).alias("n"), F.sum(length).alias("total"), F.max(length).alias("top"))


def choose_buckets(top: np.ndarray, n: np.ndarray, total: np.ndarray, k: int) -> tuple[list[int], int]:
    """Upper lengths of at most ``k`` buckets with the least padding, and that padding.

    ``best[j]``: least padding of the bins before j with the buckets so far.  A bucket of bins i..j-1 costs
    ``top[j-1]`` times its items less their lengths.
    """
    m = len(top)
    if not m:
        return [], 0
    items = np.concatenate([[0], np.cumsum(n)]).astype(np.float64)
    sums = np.concatenate([[0], np.cumsum(total)]).astype(np.float64)
    best = np.full(m + 1, np.inf)
    best[0] = 0
    back: list[np.ndarray] = []
    for _ in range(min(k, m)):
        new, came = best.copy(), np.full(m + 1, -1)
        spans = [(1, m, 0, m - 1)]
        while spans:
            low, high, first, last = spans.pop()
            j = (low + high) // 2
            i = np.arange(first, min(last, j - 1) + 1)
            cost = best[i] + top[j - 1] * (items[j] - items[i]) - (sums[j] - sums[i])
            at = int(cost.argmin())
            if cost[at] < new[j]:
                new[j], came[j] = cost[at], i[at]
            if low < j:
                spans.append((low, j - 1, first, int(i[at])))
            if j < high:
                spans.append((j + 1, high, int(i[at]), last))
        back.append(came)
        best = new
    j, uppers = m, []
    for came in reversed(back):
        if j and came[j] >= 0:
            uppers.append(int(top[j - 1]))
            j = int(came[j])
    return uppers[::-1], int(best[m])


def one_by_one(df: DataFrame, doc: str) -> DataFrame:
    """``df`` (doc, length) with ``_copy``, the number of each row among those of its id and length."""
    alike = df.groupBy(doc, "length").agg(F.count(F.lit(1)).alias("_n"))
    cut = alike.withColumn("_first", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_n") - 1, F.lit(ALIKE).cast("long"))))
    # Dealt out again before the copies are made, since one task may hold all of a common id.
    dealt = cut.repartition(doc, "length", "_first")
    return dealt.select(doc, "length", F.explode(F.sequence(F.col("_first"), F.least(F.col("_first") + ALIKE, F.col("_n")) - 1)).alias("_copy"))


def pack(df: DataFrame, doc: str = "doc_id", length: str = "length", buckets: int = 16, budget: int = 1 << 16) -> DataFrame:
    """``(doc, length, bucket, bucket_length, batch_id, padding)`` for each row."""
    df = df.select(F.col(doc), F.coalesce(F.col(length), F.lit(0)).cast("long").alias("length"))
    bins = sorted(histogram(df, "length").collect())
    top, n, total = (np.array([r[c] for r in bins], np.int64) for c in ("top", "n", "total"))
    uppers, _ = choose_buckets(top, n, total, buckets)
    bounds = F.array(*[F.lit(u).cast("long") for u in uppers]) if uppers else F.array().cast("array<long>")
    items = [int(n[(top <= u) & (top > low)].sum()) for low, u in zip([-1, *uppers], uppers, strict=False)]
    shards = F.array(*[F.lit(max(1, ceil(c / SHARD))) for c in items]) if items else F.array().cast("array<int>")
    placed = one_by_one(df, doc).withColumn("bucket", F.size(F.filter(bounds, lambda u: u < F.col("length"))))
    placed = placed.withColumn("bucket_length", F.get(bounds, "bucket"))
    placed = placed.withColumn("_shard", F.pmod(F.xxhash64(doc, "length", "_copy"), F.get(shards, "bucket")).cast("int"))
    order = Window.partitionBy("bucket", "_shard").orderBy("length", doc, "_copy")
    per_batch = F.greatest(F.lit(1), F.expr(f"{int(budget)} div greatest(bucket_length, 1)"))
    number = ((F.row_number().over(order) - 1) / per_batch).cast("long")
    return placed.select(doc, "length", "bucket", "bucket_length", F.concat_ws("-", "bucket", "_shard", number).alias("batch_id"), (F.col("bucket_length") - F.col("length")).alias("padding"))


def byte_lengths(df: DataFrame, text: str = "text") -> DataFrame:
    """Lengths for a byte vocabulary: one token a UTF-8 byte; null is empty."""
    return df.withColumn("length", F.coalesce(F.octet_length(text), F.lit(0)).cast("long"))
