"""Small helpers for operators that work on Arrow batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Most UTF-8 bytes and rows that one step of an operator handles at once.
STEP_BYTES, STEP_ROWS = 2 << 20, 1024


def col(name: str) -> Column:
    """The column of just this name, dots and backticks included."""
    return F.col("`" + name.replace("`", "``") + "`")


def map_arrow(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: T.StructType) -> DataFrame:
    """``df.mapInArrow`` for columns of any name: Spark itself takes dots in a name as a path."""
    names, made = df.columns, schema.names
    if not any(c in name for name in (*names, *made) for c in ".`"):
        return df.mapInArrow(run, schema)

    def renamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for out in run(b.rename_columns(names) for b in batches):
            yield out.select(made).rename_columns([f"c{i}" for i in range(len(made))])

    plain = T.StructType([T.StructField(f"c{i}", f.dataType) for i, f in enumerate(schema.fields)])
    return df.toDF(*[f"c{i}" for i in range(len(names))]).mapInArrow(renamed, plain).toDF(*made)


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column and its n+1 offsets; null is empty."""
    column = column.fill_null("") if column.null_count else column
    column = column.cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def steps(batches: Iterator[pa.RecordBatch], column: str | None) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each holds few bytes of ``column`` (or one long text) and few rows."""
    for batch in batches:
        if not batch.num_rows:
            continue
        if column is None:
            ends = np.arange(1, batch.num_rows + 1) * 0
        else:
            sizes = pa.compute.binary_length(batch.column(column)).fill_null(0)
            ends = np.cumsum(np.asarray(sizes, np.int64))
        start = 0
        while start < batch.num_rows:
            done = ends[start - 1] if start else 0
            stop = int(np.searchsorted(ends, done + STEP_BYTES, "right"))
            stop = min(max(stop, start + 1), start + STEP_ROWS, batch.num_rows)
            yield batch.slice(start, stop - start)
            start = stop


def add_columns(batch: pa.RecordBatch, drop: set[str], new: dict[str, pa.Array]) -> pa.RecordBatch:
    """``batch`` without the columns in ``drop`` (and without any that ``new`` names), then ``new``."""
    kept = {n: batch.column(n) for n in batch.schema.names if n not in drop and n not in new}
    return pa.RecordBatch.from_pydict(kept | new)


def per_batch(step: Callable[[pa.RecordBatch], pa.RecordBatch], column: str | None):
    """A ``mapInArrow`` function that applies ``step`` to bounded slices."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in steps(batches, column):
            yield step(part)

    return run


def whole_groups(batches: Iterator[pa.RecordBatch], key: str, least: int = 20_000) -> Iterator[pa.Table]:
    """Regroup batches sorted by ``key`` into tables that never split a key's run."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        rows += batch.num_rows
        if rows < least:
            continue
        table = pa.Table.from_batches(held).combine_chunks()
        keys = table.column(key).to_numpy()
        cut = int(np.searchsorted(keys, keys[-1], "left"))
        if cut:
            yield table.slice(0, cut)
        rest = table.slice(cut)
        held, rows = rest.to_batches(), rest.num_rows
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def group_labels(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """For n nodes and undirected links (a, b): the smallest node of each node's component."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        while True:
            jumped = new[new]
            if (jumped == new).all():
                break
            new = jumped
        if (new == label).all():
            return label
        label = new
