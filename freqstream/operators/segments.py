"""Compact segments of bit streams, histograms, and bit planes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hashes


def compact(df: DataFrame, bit: Column, by: list[str] | None = None, form: str = "rows") -> DataFrame:
    """Length and positions of 1s of a segment (of each group ``by``); null bits are 0.

    ``rows``: the positions, one a row, which is what large streams use.  ``array``: one row a segment.
    """
    by = by or []
    one = F.coalesce(bit, F.lit(False))
    if form == "rows":
        return df.where(one).select(*by, "pos")
    ones = F.sort_array(F.collect_list(F.when(one, F.col("pos"))))
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("len"), ones.alias("ones"))


def expand(segments: DataFrame, first: Column | int = 1) -> DataFrame:
    """The bits of segments in array form, one a row, from position ``first`` on."""
    first = F.lit(first) if isinstance(first, int) else first
    kept = [c for c in segments.columns if c not in ("len", "ones")]
    spread = segments.where("len > 0").withColumn("pos", F.explode(F.sequence(first, first + F.col("len") - 1)))
    return spread.select(*kept, "pos", F.array_contains("ones", F.col("pos").cast("long")).alias("bit"))


def norm0(df: DataFrame, bit: Column, by: list[str] | None = None) -> DataFrame:
    """The number of 1s."""
    return df.groupBy(*(by or [])).agg(F.count_if(F.coalesce(bit, F.lit(False))).alias("ones"))


def by_item(df: DataFrame, item: str = "item") -> DataFrame:
    """The segment of every item: its ascending positions.  Sorts everything; the sift avoids it."""
    return df.groupBy(item).agg(F.sort_array(F.collect_list("pos")).alias("ones"))


def histogram(df: DataFrame, item: str = "item", null_as_item: bool = True) -> DataFrame:
    """``(item, freq)``; partial counts meet in one shuffle.  Null is an item unless told otherwise."""
    return (df if null_as_item else df.where(F.col(item).isNotNull())).groupBy(F.col(item).alias("item")).agg(F.count(F.lit(1)).alias("freq"))


def histogram_bucketed(df: DataFrame, item: str = "item", buckets: int = 256) -> DataFrame:
    """The histogram by way of hash buckets (pairwise independent), each resolved on its own; the bucket is kept."""
    key = hashes.key_of(F.col(item), df.schema[item].dataType.simpleString())
    hashed = df.select(hashes.column_of(key, hashes.family(1, 1)[0], buckets).cast("int").alias("bucket"), F.col(item).alias("item"))
    return hashed.groupBy("bucket", "item").agg(F.count(F.lit(1)).alias("freq"))


def bucket_report(histogram: DataFrame) -> DataFrame:
    """Most distinct items of a bucket, and the work of resolving buckets: over items, frequency times the bucket's items."""
    per = histogram.groupBy("bucket").agg(F.count(F.lit(1)).alias("distinct_items"), F.sum("freq").alias("freq"))
    return per.agg(F.max("distinct_items").alias("max_distinct"), F.sum(F.col("freq") * F.col("distinct_items")).alias("work"))


def plane_count(bound: int) -> int:
    """Bit planes of integers up to ``bound``: 0 to the highest set bit."""
    return max(1, int(bound).bit_length())


def bit_planes(df: DataFrame, value: str, bound: int) -> DataFrame:
    """``(plane, pos)`` of every 1 in the binary digits of ``value``; only set bits become rows.

    Values that are null, negative or over ``bound`` raise an error at run time.
    """
    v = F.col(value).cast("long")
    checked = F.when(v.between(0, bound), v).otherwise(F.raise_error(F.concat(F.lit("outside 0..bound: "), F.coalesce(v.cast("string"), F.lit("null")))).cast("long"))
    planes = F.filter(F.sequence(F.lit(0), F.lit(plane_count(bound) - 1)), lambda i: F.getbit(F.col("_v"), i) == 1)
    carried = [c for c in df.columns if c not in (value, "plane")]
    return df.withColumn("_v", checked).select(*carried, F.explode(planes).alias("plane"))
