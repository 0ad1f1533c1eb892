"""Token counts without ids: pieces are counted once per distinct pre-token.

``count_tokens`` works over the whole corpus with one exchange of texts' contents.  Each task gathers
posting lists: for a block of documents, one row per distinct pre-token with its (document, frequency)
entries packed into three bytes each, in rows of at most ``ROW`` entries.  The rows go to the partition of
their pre-token and are sorted there, so the pieces of a pre-token are counted once, at the head of its run,
and meet all its frequencies; the products are added up by document before they are exchanged.  A pre-token
with full rows is a frequent one: its rows are dealt over ``SALTS`` parts by block and it is counted once in
each.  Documents are known by their place in the input's partition, which a scan gives again after a loss;
an input whose partitions may come back in another order should be written first.

``count_tokens_in_tasks`` does the same within each task, with a dictionary of at most ``KEEP`` entries that
the Python worker keeps; nothing is shuffled, and a pre-token is counted once in each task.

Defined cases: null text counts as empty and has 0 tokens; special strings inside a text are one token
each, as the library reads them; repeated rows are counted apart and alike; an empty table gives an empty
result; long texts are handled whole; other columns pass through, whatever their names, but for the two
that are added.
"""

from __future__ import annotations

import functools
import itertools
import os
from collections import Counter, defaultdict
from collections.abc import Iterator
from operator import mul

import numpy as np
from freqstream import _tokenizer_assets
import pyarrow as pa
import regex
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow import add_columns, col, map_arrow, per_batch, steps
from .bpe import _path, _schema, byte_characters

#: Entries of a worker's dictionary of piece counts; a full dictionary starts anew.
KEEP = 400_000
#: Entries and documents of a block of posting lists, and entries of one row.
BLOCK_ENTRIES, BLOCK_DOCS, ROW = 4_000_000, 1 << 16, 1024
#: Parts of a frequent pre-token's rows.
SALTS = 64
#: One entry: the document's place in its block and a frequency; larger frequencies take several entries.
ENTRY = np.dtype([("at", "<u2"), ("times", "u1")])
MOST = 255
#: Documents of a section of a block, and one packed sum of a section.
SECTION = 1024
SUM = np.dtype([("at", "<u2"), ("n", "<u4")])
#: Characters whose classes all Unicode versions since 9 agree on.  Texts with others are split by the library.
AGREED = regex.compile(r"[\x00-՗Ḁ-⁰₠-₿℀-↋←-⏿─-⯿　-龥가-힣！-￮\U0001F300-\U0001F64F]*+")


class PieceCounter:
    """The library's tokenizer with a dictionary from pre-token to number of pieces."""

    def __init__(self, file: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(file)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        special = sorted((t.content for t in self.tokenizer.get_added_tokens_decoder().values()), key=len, reverse=True)
        self.special = frozenset(special)
        named = "|".join(map(regex.escape, special))
        self.split_special = regex.compile(f"({named})") if named else None
        self.split = regex.compile(_tokenizer_assets.PATTERN)
        self.byte = {c: b for b, c in enumerate(byte_characters())}
        self.known: dict[str, int] = dict.fromkeys(self.special, 1)

    def pre_tokens(self, text: str) -> list[str]:
        """The pre-tokens of a text; special strings stand alone."""
        parts = self.split_special.split(text) if self.split_special and self.split_special.search(text) else [text]
        out: list[str] = []
        for part in parts:
            if part in self.special:
                out.append(part)
            elif AGREED.fullmatch(part):
                out += self.split.findall(part)
            else:
                out += [bytes([self.byte[c] for c in shown]).decode() for shown, _ in self.tokenizer.pre_tokenizer.pre_tokenize_str(part)]
        return out

    def learn(self, distinct: set[str]) -> None:
        """Count the pieces of pre-tokens that the dictionary lacks."""
        new = list(distinct.difference(self.known))
        if not new:
            return
        if len(self.known) + len(new) > KEEP:
            self.known = dict.fromkeys(self.special, 1)
            new = list(distinct.difference(self.known))
        for at in range(0, len(new), 50_000):
            some = new[at : at + 50_000]
            found = self.tokenizer.encode_batch_fast(some, add_special_tokens=False)
            self.known.update(zip(some, map(len, found), strict=True))

    def counts(self, texts: list[str]) -> list[int]:
        frequencies = [Counter(self.pre_tokens(t)) for t in texts]
        self.learn(set().union(*frequencies))
        look = self.known.__getitem__
        return [sum(map(mul, map(look, f), f.values())) for f in frequencies]


@functools.lru_cache(maxsize=4)
def counter(file: str) -> PieceCounter:
    """One per Python worker."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return PieceCounter(file)


def count_tokens_in_tasks(df: DataFrame, text: str = "text", file: str = "byte_bpe_50k.json", out: str = "n_tokens") -> DataFrame:
    """Replace ``text`` by ``n_bytes`` and ``out``, its number of tokens."""

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        column = batch.column(text).fill_null("")
        n = counter(_path(file)).counts(column.to_pylist())
        return add_columns(batch, {text}, {"n_bytes": pa.compute.binary_length(column).cast(pa.int64()), out: pa.array(n, pa.int64())})

    return map_arrow(df, per_batch(step, text), _schema(df, {text}, {"n_bytes": T.LongType(), out: T.LongType()}))


class Block:
    """Posting lists of the documents of one block, while they are gathered."""

    def __init__(self):
        self.ids: defaultdict[str, int] = defaultdict(itertools.count().__next__)
        self.kinds: list[np.ndarray] = []
        self.times: list[np.ndarray] = []
        self.docs = self.entries = 0

    def add(self, frequencies: Counter) -> None:
        self.kinds.append(np.fromiter(map(self.ids.__getitem__, frequencies), np.int32, len(frequencies)))
        self.times.append(np.fromiter(frequencies.values(), np.int32, len(frequencies)))
        self.docs += 1
        self.entries += len(frequencies)

    def full(self) -> bool:
        return self.entries >= BLOCK_ENTRIES or self.docs >= BLOCK_DOCS

    def rows(self) -> tuple[pa.Array, pa.Array]:
        """Pre-tokens and packed entries; the lists that were gathered are gone then."""
        sizes = [len(k) for k in self.kinds]
        kind, times, at = np.concatenate(self.kinds), np.concatenate(self.times), np.repeat(np.arange(self.docs, dtype=np.int32), sizes)
        self.kinds, self.times = [], []
        copies = np.maximum((times + MOST - 1) // MOST, 1)
        if (copies > 1).any():
            last = np.cumsum(copies) - 1
            left = times - MOST * (copies - 1)
            kind, at, times = np.repeat(kind, copies), np.repeat(at, copies), np.full(int(copies.sum()), MOST, np.int32)
            times[last] = left
        order = np.argsort(kind, kind="stable")
        kind = kind[order]
        packed = np.empty(len(kind), ENTRY)
        packed["at"], packed["times"] = at[order], times[order]
        heads = np.flatnonzero(np.append(True, kind[1:] != kind[:-1]))
        lengths = np.diff(np.append(heads, len(kind)))
        rows = (lengths + ROW - 1) // ROW
        within = np.arange(int(rows.sum())) - np.repeat(np.cumsum(rows) - rows, rows)
        starts = np.repeat(heads, rows) + within * ROW
        offsets = (np.append(starts, len(kind)) * ENTRY.itemsize).astype(np.int32)
        entries = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(offsets), pa.py_buffer(packed.tobytes())])
        return pa.array(list(self.ids), pa.string()).take(pa.array(kind[starts])), entries


def postings(df: DataFrame, text: str = "text", file: str = "byte_bpe_50k.json", n_bytes: str = "n_bytes") -> DataFrame:
    """Rows of two kinds: ``(block, at, doc)`` of each document and ``(block, pre_token, entries)``; both with a salt."""
    others = [f for f in df.schema.fields if f.name not in (text, n_bytes)]
    own = T.StructType([*others, T.StructField(n_bytes, T.LongType())])
    schema = T.StructType([T.StructField("block", T.LongType()), T.StructField("at", T.IntegerType()), T.StructField("doc", own), T.StructField("pre_token", T.StringType()), T.StructField("salt", T.IntegerType()), T.StructField("entries", T.BinaryType())])
    names = [f.name for f in others]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 32
        gathered, kind = Block(), None
        split = counter(_path(file)).pre_tokens

        def flush() -> Iterator[pa.RecordBatch]:
            if not gathered.entries:
                return
            tokens, entries = gathered.rows()
            common = pa.compute.greater_equal(pa.compute.binary_length(entries), ROW * ENTRY.itemsize)
            salt = 1 + xxhash.xxh32_intdigest(str(number)) % SALTS
            salts = pa.compute.if_else(common, pa.scalar(salt, pa.int32()), pa.scalar(0, pa.int32()))
            for a in range(0, len(tokens), 20_000):
                n = len(part := tokens.slice(a, 20_000))
                columns = {"block": pa.array(np.full(n, number)), "at": pa.nulls(n, pa.int32()), "doc": pa.nulls(n, kind), "pre_token": part, "salt": salts.slice(a, 20_000), "entries": entries.slice(a, 20_000)}
                yield pa.RecordBatch.from_pydict(columns)

        for batch in steps(batches, text):
            column = batch.column(text).fill_null("")
            sizes = pa.compute.binary_length(column).cast(pa.int64())
            doc = pa.StructArray.from_arrays([*(batch.column(n) for n in names), sizes], [*names, n_bytes])
            kind = doc.type
            start = 0
            for i, t in enumerate(column.to_pylist()):
                gathered.add(Counter(split(t)))
                if gathered.full() or i + 1 == batch.num_rows:
                    n = i + 1 - start
                    at = np.arange(gathered.docs - n, gathered.docs, dtype=np.int32)
                    yield pa.RecordBatch.from_pydict({"block": pa.array(np.full(n, number)), "at": pa.array(at), "doc": doc.slice(start, n), "pre_token": pa.nulls(n, pa.string()), "salt": pa.array(at), "entries": pa.nulls(n, pa.binary())})
                    start = i + 1
                if gathered.full():
                    yield from flush()
                    gathered, number = Block(), number + 1
        yield from flush()

    return map_arrow(df.select(*map(col, [*names, text])), run, schema)


def _added_up(held: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``(block, at, n)`` parts with one sum for each document."""
    block, at, n = (np.concatenate(x) for x in zip(*held, strict=True))
    order = np.lexsort((at, block))
    block, at, n = block[order], at[order], n[order]
    first = np.flatnonzero(np.append(True, (block[1:] != block[:-1]) | (at[1:] != at[:-1])))
    return block[first], at[first], np.add.reduceat(n, first)


def _products(file: str):
    """Of postings sorted by pre-token: frequency times pieces, added up by document as far as memory is kept, a row for each section."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = counter(_path(file)).tokenizer
        last: dict[str, int] = {}
        held: list[tuple[np.ndarray, ...]] = []
        size, kind = 0, None

        def out(block: np.ndarray, at: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
            section = at // SECTION
            heads = np.flatnonzero(np.append(True, (block[1:] != block[:-1]) | (section[1:] != section[:-1])))
            packed = np.empty(len(at), SUM)
            packed["at"], packed["n"] = at, n
            offsets = (np.append(heads, len(at)) * SUM.itemsize).astype(np.int32)
            sums = pa.Array.from_buffers(pa.binary(), len(heads), [None, pa.py_buffer(offsets), pa.py_buffer(packed.tobytes())])
            yield pa.RecordBatch.from_pydict({"block": pa.array(block[heads]), "section": pa.array(section[heads]), "at": pa.array(np.full(len(heads), -1, np.int32)), "doc": pa.nulls(len(heads), kind), "sums": sums})

        for batch in batches:
            kind = batch.schema.field("doc").type
            named = batch.column("pre_token").is_valid()
            docs = batch.filter(pa.compute.invert(named))
            if docs.num_rows:
                section = pa.array(docs.column("at").to_numpy() // SECTION)
                yield pa.RecordBatch.from_pydict({"block": docs.column("block"), "section": section, "at": docs.column("at"), "doc": docs.column("doc"), "sums": pa.nulls(docs.num_rows, pa.binary())})
            batch = batch.filter(named)
            if not batch.num_rows:
                continue
            coded = batch.column("pre_token").dictionary_encode()
            tokens = coded.dictionary.to_pylist()
            new = [t for t in tokens if t not in last]
            last.update(zip(new, map(len, tokenizer.encode_batch_fast(new, add_special_tokens=False)), strict=True))
            pieces = np.array([last[t] for t in tokens], np.int64)[coded.indices.to_numpy()]
            last = {tokens[-1]: last[tokens[-1]]}
            lists = batch.column("entries")
            offsets = np.frombuffer(lists.buffers()[1], np.int32)[lists.offset : lists.offset + len(lists) + 1]
            packed = np.frombuffer(lists.buffers()[2], np.uint8)[offsets[0] : offsets[-1]].view(ENTRY)
            sizes = np.diff(offsets) // ENTRY.itemsize
            held.append((np.repeat(batch.column("block").to_numpy(), sizes), packed["at"].astype(np.int32), packed["times"] * np.repeat(pieces, sizes)))
            size += len(packed)
            if size > 1_500_000:
                held = [_added_up(held)]
                size = len(held[0][0])
                if size > 1_000_000:
                    yield from out(*held[0])
                    held, size = [], 0
        if held:
            yield from out(*_added_up(held))

    return run


def _totals(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(doc, n)`` of sections in order, each with its packed sums before its documents."""
    now, total = None, np.zeros(SECTION, np.int64)
    for batch in batches:
        if not batch.num_rows:
            continue
        block, section, at = (batch.column(c).to_numpy() for c in ("block", "section", "at"))
        heads = np.flatnonzero(np.append(True, (block[1:] != block[:-1]) | (section[1:] != section[:-1])))
        n = np.zeros(len(at), np.int64)
        for start, stop in itertools.pairwise([*heads.tolist(), len(at)]):
            if now != (block[start], section[start]):
                now = (block[start], section[start])
                total[:] = 0
            first_doc = start + int(np.searchsorted(at[start:stop], 0))
            for packed in batch.column("sums").slice(start, first_doc - start).to_pylist():
                part = np.frombuffer(packed, SUM)
                total[part["at"] % SECTION] += part["n"]
            n[first_doc:stop] = total[at[first_doc:stop] % SECTION]
        docs = pa.RecordBatch.from_pydict({"doc": batch.column("doc"), "n": pa.array(n)}).filter(pa.array(at >= 0))
        if docs.num_rows:
            yield docs


def _typed(rows: DataFrame, **kinds: str | None) -> T.StructType:
    """A schema; columns without a type have the type they have in ``rows``."""
    out = T.StructType()
    for name, kind in kinds.items():
        out = out.add(name, kind or rows.schema[name].dataType)
    return out


def count_tokens(df: DataFrame, text: str = "text", file: str = "byte_bpe_50k.json", out: str = "n_tokens", n_bytes: str = "n_bytes") -> DataFrame:
    """Replace ``text`` by ``n_bytes`` and ``out``, its number of tokens, counted once per distinct pre-token of the corpus."""
    rows = postings(df, text, file, n_bytes)
    products = rows.repartition("pre_token", "salt").sortWithinPartitions("pre_token").mapInArrow(_products(file), _typed(rows, block="long", section="integer", at="integer", doc=None, sums="binary"))
    docs = products.repartition("block", "section").sortWithinPartitions("block", "section", "at").mapInArrow(_totals, _typed(rows, doc=None, n="long"))
    names = [c for c in df.columns if c not in (text, n_bytes, out)]
    return docs.select(*[F.col("doc")[c].alias(c) for c in [*names, n_bytes]], F.col("n").alias(out))
