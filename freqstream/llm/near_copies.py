"""SimHash near-dedup for pipeline stages: near copies by exact Jaccard similarity of word shingles.

Every distinct normalised text (lower case, single spaces) is one node.  Candidates are, first, the links of
``simhash.links``: fingerprints of the nodes' shingles, compared in tiles.  A 64-bit fingerprint holds near copies
only within few bits; texts of similarity 0.8 are some 10 bits apart, and no radius that keeps them still parts
strangers by blocks.  So, for the rest, each node also has ``BANDS`` keys of ``ROWS_OF_BAND`` minima of its shingle
hashes; two texts of similarity s share one with probability 1 - (1 - s^ROWS_OF_BAND)^BANDS, 0.999997 at 0.8.
Nodes that are candidates of each other form loose groups, and within a loose group every pair is confirmed by its
exact similarity.  A large group is cut into parts and every two parts meet; of each comparison only a spanning
forest of the confirmed links is kept.

Defined cases: null or empty text, or text of white space only, is one node; texts of fewer words than a shingle
are one shingle; of equal rows one stays; rows without an id are rows like any other, and stay only where no copy
has an id; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.components import components
from ..session import materialize
from . import simhash
from .arrow import add_columns, col, group_labels, map_arrow, per_batch, whole_groups
from .bpe import _schema

BANDS, ROWS_OF_BAND = 24, 4
#: Most texts and bytes of one part of a loose group.
PART, PART_BYTES = 512, 4 << 20
_SEED, _CHUNK = 42, 1 << 12
_drawn = np.random.default_rng(5)
_FACTORS = _drawn.integers(0, 1 << 64, BANDS * ROWS_OF_BAND, np.uint64) | np.uint64(1)
_SHIFTS = _drawn.integers(0, 1 << 64, BANDS * ROWS_OF_BAND, np.uint64)


def _all_shingles(joined: bytes, words: int) -> np.ndarray:
    """Hashes of the shingles of a normalised text, repeats included."""
    if not joined:
        return np.zeros(0, np.uint64)
    parts = joined.split(b" ")
    ends = np.cumsum([len(p) + 1 for p in parts]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1]).tolist()
    digest = xxhash.xxh64_intdigest
    return np.array([digest(joined[a:b], _SEED) for a, b in zip(starts, ends[min(words, len(parts)) - 1 :].tolist(), strict=False)], np.uint64)


def _shingles(joined: bytes, words: int) -> np.ndarray:
    """Distinct hashes of the shingles of a normalised text, sorted."""
    return np.unique(_all_shingles(joined, words))


def _normal(text: str | None) -> bytes:
    return b" ".join((text or "").encode().lower().split())


def _bands(hashes: np.ndarray) -> bytes:
    """The keys of one text; a text without shingles has those of no other."""
    least = np.full(BANDS * ROWS_OF_BAND, ~np.uint64(0))
    for at in range(0, len(hashes), _CHUNK):
        least = np.minimum(least, (hashes[at : at + _CHUNK, None] * _FACTORS + _SHIFTS).min(0))
    rows = least.reshape(BANDS, -1)
    return np.array([xxhash.xxh64_intdigest(r.tobytes(), i) for i, r in enumerate(rows)], np.uint64).tobytes()


def _sign(text: str, words: int):
    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        node, prints, keys, size = [], [], [], []
        for t in batch.column(text).to_pylist():
            joined = _normal(t)
            hashes = _all_shingles(joined, words)
            node.append(xxhash.xxh64_intdigest(joined, _SEED))
            prints.append(simhash.majority(hashes))
            keys.append(np.frombuffer(_bands(np.unique(hashes)), np.int64))
            size.append(len(joined))
        new = {"_fp": pa.array(np.array(prints, np.uint64).view(np.int64)), "_node": pa.array(np.array(node, np.uint64).view(np.int64)), "_keys": pa.array(keys, pa.list_(pa.int64())), "_size": pa.array(size, pa.int64())}
        return add_columns(batch, set(), new)

    return step


def _stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links of the nodes of each key to the smallest of them; rows come sorted by key and node."""
    for table in whole_groups(batches, "key"):
        key, node = table.column("key").to_numpy(), table.column("node").to_numpy()
        first = node[np.searchsorted(key, key, "left")]
        hung = first != node
        yield pa.RecordBatch.from_pydict({"u": pa.array(node[hung]), "v": pa.array(first[hung])})


def similar(sets: list[np.ndarray], least: float, left: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of sets of similarity ``least`` or more; with ``left``, only of the first ``left`` and the rest."""
    sizes = np.array([len(s) for s in sets])
    items, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), sizes)
    order = np.argsort(items, kind="stable")
    values, owner = items[order], owner[order]
    tails = np.searchsorted(values, values, "right")
    heads = np.searchsorted(values, values, "left")
    where = np.empty(len(items), np.int64)
    where[order] = np.arange(len(items))
    begin = np.concatenate([[0], np.cumsum(sizes)])
    a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for i in range(len(sets) if left is None else left):
        common = np.zeros(len(sets), np.int64)
        for at in range(begin[i], begin[i + 1], _CHUNK):
            mine = where[at : min(at + _CHUNK, begin[i + 1])]
            counts = tails[mine] - heads[mine]
            flat = np.repeat(heads[mine] - np.concatenate([[0], np.cumsum(counts)[:-1]]), counts) + np.arange(counts.sum())
            common += np.bincount(owner[flat], minlength=len(sets))
        near = np.flatnonzero((common > 0) & (common >= least * (sizes[i] + sizes - common) - 1e-9))
        near = near[near > i] if left is None else near[near >= left]
        a.append(np.full(len(near), i, np.int64))
        b.append(near)
    return np.concatenate(a), np.concatenate(b)


def _confirm(words: int, least: float):
    """Confirmed links of each pair of parts, as spanning forests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, "grp", 2 * PART):
            group = table.column("grp").to_numpy()
            cuts = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1], [True]]))
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                part = table.slice(lo, hi - lo)
                node, side = part.column("node").to_numpy(), part.column("side").to_numpy()
                sets = [_shingles(_normal(t), words) for t in part.column("text").to_pylist()]
                a, b = similar(sets, least, int((side == 0).sum()) if side[-1] else None)
                label = group_labels(a, b, len(node)) if len(a) else np.arange(len(node))
                hung = np.flatnonzero(label != np.arange(len(node)))
                yield pa.RecordBatch.from_pydict({"u": pa.array(node[hung]), "v": pa.array(node[label[hung]])})

    return run


def sign(df: DataFrame, text: str = "text", words: int = 5) -> DataFrame:
    """``df`` with ``_fp``, ``_node``, ``_keys`` and ``_size`` of each text, and a number ``_row``; to be written before use."""
    made = {"_fp": T.LongType(), "_node": T.LongType(), "_keys": T.ArrayType(T.LongType()), "_size": T.LongType()}
    return map_arrow(df, per_batch(_sign(text, words), text), _schema(df, set(), made)).withColumn("_row", F.monotonically_increasing_id())


def _within_radius(signed: DataFrame) -> DataFrame:
    """Links ``(u, v)`` between nodes whose fingerprints are equal or within the radius."""
    prints = signed.groupBy(F.col("_node").alias("node")).agg(F.first("_fp").alias("fp"))
    first, _ = materialize(prints.groupBy("fp").agg(F.min("node").alias("first")), "first-of-print")
    equal = prints.join(first, "fp").where("node <> first").select(F.col("node").alias("u"), F.col("first").alias("v"))
    near = simhash.links(first.select("fp"))
    for side in ("u", "v"):
        near = near.join(first.select(F.col("fp").alias(side), F.col("first").alias(f"{side}_node")), side)
    return equal.unionByName(near.select(F.col("u_node").alias("u"), F.col("v_node").alias("v")))


def groups(signed: DataFrame, text: str = "text", words: int = 5, least: float = 0.8, part: int = PART) -> DataFrame:
    """``(node, root)`` of every node of a written signed table that is linked to another."""
    keys = signed.groupBy(F.col("_node").alias("node")).agg(F.first("_keys").alias("keys")).select("node", F.explode("keys").alias("key"))
    stars = keys.repartition("key").sortWithinPartitions("key", "node").mapInArrow(_stars, "u long, v long").distinct()
    loose = components(stars.unionByName(_within_radius(signed)), "loose-groups").withColumnRenamed("root", "loose")
    sizes = signed.select(F.col("_node").alias("node"), F.col("_size").alias("size")).distinct()
    members, _ = materialize(sizes.join(loose, "node"), "loose-members")
    parts = members.groupBy("loose").agg(F.greatest(F.ceil(F.count(F.lit(1)) / part), F.ceil(F.sum("size") / PART_BYTES)).cast("int").alias("parts"))
    placed = members.join(parts, "loose").withColumn("p", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    met = placed.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    low, high = F.least("p", "o"), F.greatest("p", "o")
    met = met.select("node", F.xxhash64("loose", low, high).alias("grp"), (F.col("p") > F.col("o")).cast("int").alias("side"))
    texts = signed.select(F.col("_node").alias("node"), F.col(text).alias("text")).join(members.select("node"), "node", "left_semi")
    rows = met.join(texts.groupBy("node").agg(F.first("text").alias("text")), "node").select("grp", "side", "node", "text")
    links = rows.repartition("grp").sortWithinPartitions("grp", "side", "node").mapInArrow(_confirm(words, least), "u long, v long")
    return components(links.distinct(), "near-copies")


def one_of_each(df: DataFrame, doc: str = "doc_id", text: str = "text", words: int = 5, least: float = 0.8) -> DataFrame:
    """One row of each component of texts of similarity ``least`` or more: that with the smallest id.

    Of different texts under that id that with the smallest hash stays, of equal rows the first as written.
    """
    signed, _ = materialize(sign(df, text, words), "signed")
    rank = F.struct(F.col(doc).isNull().alias("a"), F.col(doc).alias("b"), F.xxhash64(text).alias("c"), F.col("_row").alias("d"))
    # Copies of one text are many rows of one node, so their first is found before any join.
    nodes = signed.groupBy(F.col("_node").alias("node")).agg(F.min(rank).alias("first"))
    rooted = nodes.join(groups(signed, text, words, least), "node", "left").withColumn("root", F.coalesce("root", "node"))
    stay = rooted.groupBy("root").agg(F.min("first").alias("first")).select(F.col("first.d").alias("_row"))
    return signed.join(stay, "_row", "left_semi").select(*map(col, df.columns))
