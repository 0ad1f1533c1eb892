"""Pairwise independent hashes as integer expressions that any SQL engine evaluates alike."""

from __future__ import annotations

import random

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The Mersenne prime that all arithmetic is modulo; products stay under 2**61.
PRIME = (1 << 31) - 1


def family(d: int, seed: int) -> list[tuple[int, int, int]]:
    """Multipliers of the two limbs and an offset for each of ``d`` rows."""
    rng = random.Random(seed)
    return [(rng.randrange(1, PRIME), rng.randrange(1, PRIME), rng.randrange(PRIME)) for _ in range(d)]


#: The key of null, which no other item has.
NULL_KEY = 1 << 60


def key_of(item: Column, kind: str) -> Column:
    """A key of 60 bits: integers in 0..2**60-1 as they are, else the first 15 hex digits of the text's MD5.

    Null is an item like any other, with a key of its own.
    """
    return F.when(item.isNull(), F.lit(NULL_KEY)).otherwise(_key_of_some(item, kind))


def _key_of_some(item: Column, kind: str) -> Column:
    if kind in ("tinyint", "smallint", "int", "bigint"):
        x = item.cast("long")
        return F.when(x.between(0, (1 << 60) - 1), x).otherwise(F.raise_error(F.lit("integer keys must lie in 0..2**60-1")).cast("long"))
    return F.conv(F.substring(F.md5(item.cast("string")), 1, 15), 16, 10).cast("long")


def column_of(key: Column, constants: tuple[int, int, int] | tuple[Column, Column, Column], w: int) -> Column:
    """The column of a key in one row: both 30-bit limbs take part, so no two keys collide in every row."""
    a1, a2, b = (F.lit(c).cast("long") if isinstance(c, int) else c for c in constants)
    high, low = F.shiftright(key, 30), key.bitwiseAND((1 << 30) - 1)
    p = F.lit(PRIME).cast("long")
    return F.pmod(F.pmod(F.pmod(a1 * high, p) + F.pmod(a2 * low, p) + b, p), F.lit(w).cast("long"))
