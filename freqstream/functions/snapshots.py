"""Column expressions over snapshot and counter state.

A snapshot samples every ``gamma``-th 1 of a bit stream and keeps the block of ``gamma`` positions that each
sampled 1 lies in, with ``carry``, the number of 1s since the last sampled one.  ``carry`` is never cut to the
window: it is the phase that later samples depend on.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def block_of(pos: Column, gamma: Column | int) -> Column:
    """Number of the block of ``gamma`` positions that holds ``pos``; both count from one."""
    return ((pos - 1 - F.pmod(pos - 1, F.lit(gamma) if isinstance(gamma, int) else gamma)) / gamma).cast("long") + 1


def value(q: Column, carry: Column, gamma: Column) -> Column:
    """The estimate of the number of 1s."""
    return gamma * F.size(q) + carry


def in_window(q: Column, gamma: Column, first: Column) -> Column:
    """Blocks that still hold a position from ``first`` on."""
    return F.filter(q, lambda b: b * gamma >= first)


def shrink(q: Column, gamma: Column, t: Column, n: Column, r: Column | int) -> Column:
    """The blocks of the window shorter by ``r`` at time ``t``."""
    return in_window(q, gamma, t - (n - r) + 1)


def decrement(q: Column, carry: Column, gamma: Column, r: Column) -> tuple[Column, Column]:
    """``(q, carry)`` as if the newest ``r`` 1s had never come; ``r`` is at most the value.

    While the carry covers ``r`` only it falls; beyond, the newest d blocks go, with d just enough, and the
    carry takes up the rest.
    """
    dropped = F.when(r <= carry, F.lit(0)).otherwise(F.ceil((r - carry) / gamma)).cast("int")
    return F.slice(q, F.lit(1), F.greatest(F.size(q) - dropped, F.lit(0))), gamma * dropped + carry - r


def overflowed(cov_start: Column, t: Column, n: Column) -> Column:
    """True where trimming has cut into the window (positions before the stream are zeros)."""
    return cov_start > F.greatest(F.lit(1), t - n + 1)


def estimate(q: Column, carry: Column, gamma: Column) -> Column:
    """A frequency that is never too large: the value less the most that it can exceed the truth."""
    return F.greatest(value(q, carry, gamma) - 2 * (gamma - 1), F.lit(0))
