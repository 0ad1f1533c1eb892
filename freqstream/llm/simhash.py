"""SimHash near-duplicates by exact comparison of tiles.

Fingerprints are formed per document (numpy adds up the bits of all shingle hashes) and only distinct ones
are compared.  Two fingerprints within ``radius`` bits agree on at least one of ``radius + 1`` blocks of
bits, so pairs need comparing only within groups of equal block value; this loses none.  A group of at most
``TILE`` fingerprints is one tile.  A larger one is cut into tiles of equal population count (and a hash
where even those are large); two tiles meet only if their population counts differ by at most ``radius``,
since the distance is never smaller than that difference.  Tiles are compared with numpy's exclusive-or and
bit counts; of each comparison only a spanning forest of the links is kept, which leaves components as they
are.  Components come from alternating stars over the links.

Defined cases: null or empty text, or text of white space only, has fingerprint zero and links like any
other; texts of fewer words than a shingle hash as a whole; equal texts share a component; equal rows are all
returned; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.components import components
from ..plans.skew import heavy_keys, join_heavy
from ..session import materialize
from .arrow import add_columns, group_labels, map_arrow, per_batch, whole_groups
from .bpe import _schema

#: Most fingerprints of one tile.
TILE = 2048
_ROWS = 512
_SEED = 42


def fingerprint(text: str, words: int = 3) -> int:
    """The 64-bit fingerprint of one text, unsigned."""
    parts = text.encode().lower().split()
    if not parts:
        return 0
    joined = b" ".join(parts)
    ends = np.cumsum([len(p) + 1 for p in parts]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1]).tolist()
    ends = ends.tolist()
    width = min(words, len(parts))
    digest, seed = xxhash.xxh64_intdigest, _SEED
    return majority(np.array([digest(joined[a:b], seed) for a, b in zip(starts, ends[width - 1 :], strict=False)], "<u8"))


def majority(hashes: np.ndarray) -> int:
    """The bits set in over half of the hashes."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    bits = (2 * ones > len(hashes)).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view("<u8")[0])


def fingerprints(df: DataFrame, text: str = "text", words: int = 3) -> DataFrame:
    """``df`` without ``text``, with ``fp``, the fingerprint as a signed long."""

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = np.array([fingerprint(t or "", words) for t in batch.column(text).to_pylist()], np.uint64)
        return add_columns(batch, {text}, {"fp": pa.array(found.view(np.int64))})

    return map_arrow(df, per_batch(step, text), _schema(df, {text}, {"fp": T.LongType()}))


def _blocks(fp: Column, radius: int) -> Column:
    """One group number for each block of bits; two fingerprints within the radius share one at least."""
    cuts = [64 * i // (radius + 1) for i in range(radius + 2)]
    out = []
    for i, (low, high) in enumerate(zip(cuts, cuts[1:], strict=False)):
        part = F.shiftrightunsigned(fp, low).bitwiseAND(F.lit((1 << (high - low)) - 1 if high - low < 63 else -1))
        out.append(part * F.lit(radius + 1) + F.lit(i) if radius > 1 else F.xxhash64(F.lit(i), part))
    return F.array(*out)


def _compare(radius: int):
    """Links of each group of a table sorted by group and population count, as spanning forests."""

    def links(table: pa.Table) -> pa.RecordBatch:
        group, fp = table.column("grp").to_numpy(), table.column("fp").to_numpy().view(np.uint64)
        n = len(fp)
        if len(group) > 1 and (group[1:] < group[:-1]).any():
            raise ValueError("rows are not sorted")
        pop = np.bitwise_count(fp).astype(np.int16)
        ends = np.searchsorted(group, group, "right")
        left, right, held = [], [], 0
        for a in range(0, n, _ROWS):
            b = min(a + _ROWS, n)
            for c in range(a, ends[b - 1], TILE):
                d = min(c + TILE, ends[b - 1])
                if c > b and group[a] == group[d - 1] and pop[c] - pop[b - 1] > radius:
                    break
                near = np.bitwise_count(fp[a:b, None] ^ fp[None, c:d]) <= radius
                near &= group[a:b, None] == group[None, c:d]
                i, j = np.nonzero(near)
                i, j = i + a, j + c
                keep = i < j
                left.append(i[keep])
                right.append(j[keep])
                held += int(keep.sum())
            if held > 1_000_000:
                label = group_labels(np.concatenate(left), np.concatenate(right), n)
                hung = np.flatnonzero(label != np.arange(n))
                left, right, held = [hung], [label[hung]], 0
        label = group_labels(np.concatenate(left), np.concatenate(right), n) if held or left else np.arange(n)
        hung = np.flatnonzero(label != np.arange(n))
        return pa.RecordBatch.from_pydict({"u": pa.array(fp[hung].view(np.int64)), "v": pa.array(fp[label[hung]].view(np.int64))})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, "grp"):
            yield links(table)

    return run


def links(distinct: DataFrame, radius: int = 3, tile: int = TILE) -> DataFrame:
    """Enough links ``(u, v)`` between distinct fingerprints (column fp) to keep all components."""
    keys = distinct.select("fp", F.bit_count("fp").cast("int").alias("pop"), F.explode(_blocks(F.col("fp"), radius)).alias("grp"))
    # At most radius + 1 values for each value of a block: 262,144 for the default radius.
    large = keys.groupBy("grp").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > tile).select("grp")
    large, _ = materialize(large, "large-groups")
    small = keys.join(F.broadcast(large) if radius >= 3 else large, "grp", "left_anti").select("grp", "fp", "pop")
    rest = keys.join(F.broadcast(large) if radius >= 3 else large, "grp", "left_semi")
    cells = rest.groupBy("grp", "pop").agg(F.count(F.lit(1)).alias("n")).select("grp", "pop", F.ceil(F.col("n") / tile).cast("int").alias("parts"))
    own = rest.join(cells, ["grp", "pop"]).withColumn("part", F.pmod(F.xxhash64("fp"), F.col("parts")).cast("int"))
    reach = own.withColumn("pop2", F.explode(F.sequence(F.col("pop") - radius, F.col("pop") + radius)))
    met = reach.join(cells.select("grp", F.col("pop").alias("pop2"), F.col("parts").alias("parts2")), ["grp", "pop2"])
    met = met.withColumn("part2", F.explode(F.sequence(F.lit(0), F.col("parts2") - 1)))
    here, there = F.struct("pop", "part"), F.struct(F.col("pop2").alias("pop"), F.col("part2").alias("part"))
    pairs = met.select(F.xxhash64("grp", F.least(here, there), F.greatest(here, there)).alias("grp"), "fp", "pop")
    every = small.unionByName(pairs).repartition("grp").sortWithinPartitions("grp", "pop")
    return every.mapInArrow(_compare(radius), "u long, v long").distinct()


def near_duplicates(df: DataFrame, doc: str = "doc_id", text: str = "text", words: int = 3, radius: int = 3) -> DataFrame:
    """``(doc, fp, component_id)`` of every row; a component's id is its smallest ``doc``."""
    docs, _ = materialize(fingerprints(df.select(F.col(doc).alias("doc_id"), F.col(text).alias("text")), "text", words), "fingerprints")
    first = docs.groupBy("fp").agg(F.min("doc_id").alias("first"))
    roots = components(links(docs.select("fp").distinct(), radius), "simhash").withColumnRenamed("node", "fp")
    rooted = first.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    lowest = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    classes = rooted.join(lowest, "root").select("fp", "component_id")
    heavy, _ = materialize(heavy_keys(docs, "fp", docs.count()), "heavy-prints")
    return join_heavy(docs, classes, "fp", heavy, F.monotonically_increasing_id()).select(F.col("doc_id").alias(doc), "fp", "component_id")


def hex_fingerprints(df: DataFrame) -> DataFrame:
    """``near_duplicates`` with fingerprints as 16 hex digits."""
    return df.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
