"""Connected components of a link table by alternating stars.

Each round rewrites the links twice: every node's larger neighbours are hung on the smallest node of its
neighbourhood, then every node and its smaller neighbours are hung on their smallest.  Links never outgrow
their number at the start, and the rounds needed grow with the logarithm of the longest path.  Nothing is
collected but two counters a round; every round's links are a written table in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import materialize
from .skew import LEAST, SHARE, join_heavy


def _hang(links: DataFrame, upper: bool, total: int) -> DataFrame:
    """One star step over directed links (u, v), ``total`` of them at most."""
    low = links.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).select("u", F.least("u", "m").alias("m"), "n")
    most = max(LEAST, total // SHARE)
    if total <= most:
        met = links.join(low.drop("n"), "u")
    else:
        # A star's middle has as many links as its component has nodes.
        heavy = low.where(F.col("n") > most).select("u", F.ceil(F.col("n") / most).cast("int").alias("parts"))
        met = join_heavy(links, low.drop("n"), "u", heavy, F.col("v"))
    if upper:
        hung = met.where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        hung = met.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
    return hung.where("u <> v").distinct()


def components(links: DataFrame, label: str = "components") -> DataFrame:
    """``(node, root)`` for every node of ``links`` (columns u, v); a root is its component's smallest node."""
    now, path = materialize(links.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), label)
    state, total = None, now.count()
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        larger = _hang(both, True, 2 * total)
        down = larger.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        now, path = materialize(_hang(down, False, 2 * total), label, [path])
        seen = now.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
        total = seen[0]
        if seen == state:
            break
        state = seen
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
