"""The basic sliding version as keyed state of a stream: one counter an item, held by the engine's state store.

A counter advances when its item arrives; an item that was away for a whole window starts anew.  Nothing is shuffled but
by item, and no minibatch reads the counters of absent items, which is what sets this form apart from
``frequencies.SlidingBasic``.  State may reach the window's length in items; an engine that keeps it on disk is advised.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState

from ..functions import snapshots

_STATE = "q array<long>, carry long, last_pos long"


def counters(stream: DataFrame, gamma: int, n: int) -> DataFrame:
    """The counters ``(item, q, carry, last_pos)`` that a minibatch of (item, pos) changes, in update mode.

    Null is an item like any other.
    """

    def advance(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        q, carry, last = state.get if state.exists else ([], 0, None)
        q = list(q)
        for pos in sorted(p for b in batches for p in b["pos"].tolist()):
            if last is not None and last <= pos - n:
                q, carry = [], 0
            carry, last = carry + 1, pos
            if carry == gamma:
                q.append((pos - 1) // gamma + 1)
                carry = 0
        q = [b for b in q if b * gamma >= last - n + 1]
        state.update((q, carry, last))
        yield pd.DataFrame({"item": pd.Series([key[0]], dtype=object), "q": [q], "carry": [carry], "last_pos": [last]})

    kind = stream.schema["item"].dataType.simpleString()
    return stream.select("item", "pos").groupBy("item").applyInPandasWithState(advance, f"item {kind}, {_STATE}", _STATE, "update", "NoTimeout")


def estimates(changes: DataFrame, gamma: int, n: int, t: int) -> DataFrame:
    """``(item, est, as_of_pos)`` at position ``t`` from all written changes of the counters."""
    newest = changes.groupBy("item").agg(F.max_by(F.struct("q", "carry"), "last_pos").alias("c"), F.max("last_pos").alias("last_pos")).where(F.col("last_pos") > t - n)
    width = F.lit(gamma).cast("long")
    q = snapshots.in_window(F.col("c.q"), width, F.lit(t - n + 1))
    return newest.select("item", snapshots.estimate(q, F.col("c.carry"), width).alias("est"), F.lit(t).cast("long").alias("as_of_pos"))
