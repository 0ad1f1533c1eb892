"""Joins on keys that may hold a large share of all rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A key is heavy if it has more than this share of the rows, so there are at most so many heavy keys.
SHARE = 1000
#: And more rows than this, whatever the share.
LEAST = 10_000


def heavy_keys(df: DataFrame, key: str, total: int, least: int = LEAST, share: int = SHARE) -> DataFrame:
    """``(key, parts)`` of the keys with more than ``total / share`` and ``least`` rows: fewer than ``share`` rows.

    ``parts`` is how many shares of that size the key's rows make.
    """
    most = max(least, total // share)
    counted = df.groupBy(key).agg(F.count(F.lit(1)).alias("parts")).where(F.col("parts") > most)
    return counted.select(key, F.ceil(F.col("parts") / most).cast("int").alias("parts"))


def join_heavy(left: DataFrame, right: DataFrame, key: str, heavy: DataFrame, by: Column) -> DataFrame:
    """``left`` inner-joined with ``right`` (few rows a key) on ``key``.

    Rows of heavy keys are dealt over the key's parts by ``by``, a column of ``left``, and ``right``'s rows of
    that key are repeated for each part.  ``heavy`` is broadcast; ``heavy_keys`` bounds it.
    """
    dealt = F.broadcast(heavy.select(F.col(key), F.col("parts").alias("_parts")))
    salted = left.join(dealt, key, "left").withColumn("_part", F.pmod(F.xxhash64(by), F.coalesce("_parts", F.lit(1))).cast("int")).drop("_parts")
    spread = right.join(dealt, key, "left").withColumn("_part", F.explode(F.sequence(F.lit(0), F.coalesce("_parts", F.lit(1)) - 1))).drop("_parts")
    return salted.join(spread, [key, "_part"]).drop("_part")
