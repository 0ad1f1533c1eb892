"""Homomorphic multiset fingerprints of documents.

A document is the multiset of its paragraphs (lines).  Each paragraph hashes to a wide vector and the
document's fingerprint is the sum of the vectors: ``EXACT`` lanes of 64 bits modulo 2**64 from a
cryptographic hash, which decide equality whatever the order of paragraphs, and ``SKETCH`` lanes modulo 2**32
that sum +1 or -1 for each piece of ``PIECE`` code points of the paragraph, so that their cosine estimates how
much two documents share.  Sums allow insertion and deletion: add or subtract a paragraph's vector.

Defined cases: null text counts as empty, which is one empty paragraph; equal multisets of paragraphs have
equal fingerprints and likeness 1; likeness is clipped to 0..1; texts of any length are read whole; rows of
equal id are ordered by text.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow import add_columns, map_arrow, per_batch, steps
from .bpe import _schema

EXACT, SKETCH, PIECE = 8, 128, 8
_ODD = np.uint64(0x9E3779B97F4A7C15)


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit: the finaliser of the public SplitMix64 generator."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def paragraph_sums(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Exact lanes (n x EXACT, unsigned 64) and sketch lanes (n x SKETCH, signed 32) of each text."""
    n = len(texts)
    digests, first = [], []
    for text in texts:
        first.append(len(digests))
        digests += [hashlib.blake2b(p.encode(), digest_size=8 * EXACT).digest() for p in text.split("\n")]
    exact = np.add.reduceat(np.frombuffer(b"".join(digests), "<u8").reshape(-1, EXACT), first, axis=0) if n else np.zeros((0, EXACT), np.uint64)
    return exact, _sketches(texts)


def _sketches(texts: list[str]) -> np.ndarray:
    sketch = np.zeros((len(texts), SKETCH), np.int32)
    ends = np.cumsum([len(t) for t in texts]) if texts else np.zeros(0, np.int64)
    if not len(ends) or not ends[-1]:
        return sketch
    points = np.frombuffer("".join(texts).encode("utf-32-le"), "<u4").astype(np.uint64)
    place = np.arange(len(points))
    starts = np.concatenate([[0], ends[:-1]])
    opens = np.zeros(len(points), bool)
    opens[starts[starts < len(points)]] = True
    opens[1:] |= points[:-1] == 10
    begin = np.maximum.accumulate(np.where(opens, place, 0))
    inside = place - begin
    # Line ends part paragraphs and belong to none.
    text_point = points != 10
    piece = np.flatnonzero((inside % PIECE == 0) & text_point)
    if not len(piece):
        return sketch
    hashed = np.add.reduceat(_mix((points + np.uint64(1)) * _ODD + (inside % PIECE).astype(np.uint64)) * text_point, piece)
    owner = np.searchsorted(ends, piece, "right")
    for at in range(0, len(piece), 1 << 17):
        part = hashed[at : at + (1 << 17)]
        bits = np.stack([_mix(part + np.uint64((k + 1) * int(_ODD) % 2**64)) for k in range(SKETCH // 64)], 1)
        ones = np.unpackbits(bits.view(np.uint8).reshape(len(part), -1), axis=1)
        own = owner[at : at + (1 << 17)]
        cuts = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
        sums = np.add.reduceat(ones, cuts, axis=0, dtype=np.int32)
        sizes = np.diff(np.concatenate([cuts, [len(own)]]))
        np.add.at(sketch, own[cuts], 2 * sums - sizes[:, None].astype(np.int32))
    return sketch


def combine(exact: tuple[np.ndarray, ...], sketch: tuple[np.ndarray, ...], signs: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """Sum or difference of fingerprints: inserts (+1) and deletes (-1) whole multisets of paragraphs."""
    e = sum((x if s > 0 else np.uint64(0) - x for x, s in zip(exact, signs, strict=True)), np.zeros_like(exact[0]))
    k = sum((x if s > 0 else -x for x, s in zip(sketch, signs, strict=True)), np.zeros_like(sketch[0]))
    return e, k


def shown(exact: np.ndarray, sketch: np.ndarray) -> list[str]:
    """Fingerprints as text: exact lanes in hex, a colon, sketch lanes in base64."""
    return [f"{e.tobytes().hex()}:{base64.b64encode(k.astype('<i4').tobytes()).decode()}" for e, k in zip(exact.astype("<u8"), sketch, strict=True)]


def read(fingerprint: str) -> tuple[np.ndarray, np.ndarray]:
    """The lanes of a fingerprint given as text."""
    exact, _, sketch = fingerprint.partition(":")
    return np.frombuffer(bytes.fromhex(exact), "<u8"), np.frombuffer(base64.b64decode(sketch), "<i4")


def likeness(exact_a: np.ndarray, sketch_a: np.ndarray, exact_b: np.ndarray, sketch_b: np.ndarray) -> np.ndarray:
    """1 for equal exact lanes, else the cosine of the sketch lanes, at least 0."""
    a, b = sketch_a.astype(np.float64), sketch_b.astype(np.float64)
    norm = np.sqrt((a * a).sum(1) * (b * b).sum(1))
    cosine = np.divide((a * b).sum(1), norm, out=np.zeros(len(a)), where=norm > 0)
    return np.where((exact_a == exact_b).all(1), 1.0, np.clip(cosine, 0.0, 1.0))


def fingerprints(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` without ``text``, with ``fingerprint``."""
    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        lanes = paragraph_sums(batch.column(text).fill_null("").to_pylist())
        return add_columns(batch, {text}, {"fingerprint": pa.array(shown(*lanes), pa.string())})

    return map_arrow(df, per_batch(step, text), _schema(df, {text}, {"fingerprint": T.StringType()}))


def in_reading_order(df: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows dealt into ranges of ids, sorted by falling id, each range followed by its successor's first row.

    Bounds are approximate quantiles; the driver sees one id per range.  ``_tail`` marks the extra rows, of
    which there is one per range (more where that id repeats); the last range gets the first row of all.
    """
    spark = df.sparkSession
    ranges = 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    lowest = -(1 << 63)
    keyed = df.select(F.col(doc).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"), F.coalesce(F.col(doc), F.lit(lowest)).cast("long").alias("_key"))
    quantiles = F.percentile_approx("_key", [i / ranges for i in range(1, ranges)] or [0.5], 100 * ranges)
    bounds = np.unique(np.array(keyed.agg(quantiles.alias("q")).first()["q"] or [], np.int64))

    @F.pandas_udf("int")
    def place(key):
        return pd.Series(np.searchsorted(bounds, key.to_numpy(np.int64), "left").astype(np.int32))

    placed = keyed.withColumn("_range", place("_key"))
    tops = sorted((r["_range"], r["top"]) for r in keyed.select("_key").withColumn("_range", place("_key")).groupBy("_range").agg(F.max("_key").alias("top")).collect())
    heads = [top for _, top in tops]
    goes = [r for r, _ in tops][1:] + [tops[0][0]] if tops else []

    @F.pandas_udf("array<int>")
    def targets(key, own):
        k, out = key.to_numpy(np.int64), []
        at = np.searchsorted(np.array(heads, np.int64), k)
        for i, a, r in zip(k, at, own, strict=True):
            out.append([2 * r, 2 * goes[a] + 1] if a < len(heads) and heads[a] == i else [2 * r])
        return pd.Series(out)

    spread = placed.select("doc_id", "text", "_key", F.explode(targets("_key", "_range")).alias("_to"))
    spread = spread.select("doc_id", "text", "_key", F.expr("_to div 2").cast("int").alias("_range"), F.expr("_to % 2").cast("int").alias("_tail"))
    return spread.repartitionById(ranges, "_range").sortWithinPartitions("_range", "_tail", F.desc("_key"), "text")


def compare_with_edits(df: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edit by the next document, and their likenesses."""

    def emit(rows: list[tuple[int, str]], texts: list[str]) -> pa.RecordBatch:
        """``rows``: ids and texts; ``texts``: theirs and the one after the last."""
        n = len(rows)
        edited = [t[: len(t) - len(t) // 3] + after[: len(t) // 3] for t, after in zip(texts[:n], texts[1:], strict=True)]
        exact, sketch = paragraph_sums(texts)
        exact_e, sketch_e = paragraph_sums(edited)
        return pa.RecordBatch.from_pydict(
            {
                "doc_id": pa.array([r for r, _ in rows], pa.int64()),
                "n_chars": pa.array([len(t) for t in texts[:n]], pa.int64()),
                "edited_sha256": pa.array([hashlib.sha256(t.encode()).hexdigest() for t in edited], pa.string()),
                "fingerprint": pa.array(shown(exact[:n], sketch[:n]), pa.string()),
                "edited_fingerprint": pa.array(shown(exact_e, sketch_e), pa.string()),
                "near_edited": pa.array(likeness(exact[:n], sketch[:n], exact_e, sketch_e), pa.float64()),
                "near_next": pa.array(likeness(exact[:n], sketch[:n], exact[1:], sketch[1:]), pa.float64()),
            }
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, str]] = []
        here, closed = None, True
        for batch in steps(batches, "text"):
            for i, t, r, tail in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "_range", "_tail")), strict=True):
                if r != here:
                    here, closed = r, False
                if tail:
                    if not closed:
                        yield emit(held, [x for _, x in held] + [t])
                        held, closed = [], True
                    continue
                held.append((i, t))
            if len(held) > 1:
                yield emit(held[:-1], [x for _, x in held])
                held = held[-1:]

    return in_reading_order(df, doc, text).mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
