"""Byte-level BPE encoding and decoding on Arrow batches.

The rank file (one base64 piece and its rank a line) becomes a ``tokenizers`` model once per Python
worker: the merge list holds every split of a piece into two known pieces, in order of the merged piece's
rank, so the library merges exactly as a rank-driven encoder does.  Texts are cut before the last white
space in front of a visible character, where a piece of the split pattern always starts, and each distinct
part goes to the library once; a Python worker keeps the ids of at most ``KEEP`` parts, the latest used ones,
besides those of one group of texts.  Ids travel packed (little-endian
unsigned 32-bit) or as arrays.  Offsets come from piece lengths: a running sum gives byte offsets, a
running count of UTF-8 lead bytes turns them into code points.

Defined cases: null text counts as empty; an empty text has no ids and decodes to no bytes; texts of any
length are cut, beyond ``CUT`` characters, at spaces where no piece can straddle, and encoded in groups;
repeated rows are encoded alike; other columns pass through unless the result has a column of that name,
which replaces them.
"""

from __future__ import annotations

import base64
import functools
import os
import re

import numpy as np
from freqstream import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow import add_columns, map_arrow, per_batch

#: Characters beyond which a text is cut, and characters of texts that are encoded at once.
CUT, GROUP = 1 << 18, 1 << 20
#: A space between a visible character and a letter always starts a piece of the split pattern.
SAFE_CUT = re.compile(r"(?<=[^\s]) (?=[A-Za-z])")
#: Whatever stands before it, a white space before a visible character starts a piece of the split pattern.
PART = re.compile(r"(?=[ \t\n\r]\S)")
#: Parts whose ids a Python worker keeps, and the longest of them in characters.
KEEP, LONGEST = 400_000, 64


def byte_characters() -> list[str]:
    """The printable stand-in of each byte: itself where printable Latin-1, else code points from 256 on."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in printable else chr(next(spare)) for b in range(256)]


class BytePieces:
    """One vocabulary: the library's encoder and the table that reverses it."""

    def __init__(self, rank_file: str):
        from tokenizers import Tokenizer, models, pre_tokenizers

        with open(rank_file, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        shown = byte_characters()
        name = {piece: "".join([shown[b] for b in piece]) for piece in ranks}
        merges = []
        for piece, _ in sorted(ranks.items(), key=lambda x: x[1]):
            halves = ((piece[:i], piece[i:]) for i in range(1, len(piece)))
            known = sorted((ranks[a], ranks[b], a, b) for a, b in halves if a in ranks and b in ranks)
            merges += [(name[a], name[b]) for _, _, a, b in known]
        self.encoder = Tokenizer(models.BPE({name[p]: r for p, r in ranks.items()}, merges, ignore_merges=True))
        self.encoder.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=True)
        back = {c: b for b, c in enumerate(shown)}
        size = max(ranks.values()) + 1
        self.piece: list[bytes | None] = [None] * size
        for piece, rank in ranks.items():
            self.piece[rank] = bytes([back[c] for c in name[piece]])
        self.length = np.array([len(p or b"") for p in self.piece], np.int64)
        self.all_bytes = all(bytes([b]) in ranks for b in range(256))
        self.known: dict[str, bytes] = {}
        self.before: dict[str, bytes] = {}

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text as unsigned 32-bit integers."""
        got: list[list[bytes]] = [[] for _ in texts]
        held: list[tuple[int, str]] = []
        size = 0
        for k, text in enumerate(texts):
            for some in cut_text(text):
                held.append((k, some))
                size += len(some)
                if size >= GROUP:
                    self._encode(held, got)
                    held, size = [], 0
        self._encode(held, got)
        return [np.frombuffer(b"".join(x), "<u4") for x in got]

    def _encode(self, held: list[tuple[int, str]], got: list[list[bytes]]) -> None:
        """Add the packed ids of some texts to those of their owners."""
        parts = [PART.split(some) for _, some in held]
        long = self.learn({own[0] for own in parts}, set().union(*parts))
        look = self.known.__getitem__
        for (k, _), own in zip(held, parts, strict=True):
            got[k].append(b"".join(map(look, own)))
        for part in long:
            del self.known[part]

    def learn(self, first: set[str], distinct: set[str]) -> list[str]:
        """Make all of ``distinct`` known; those that are too long to keep are returned.

        All but those in ``first`` start a piece wherever they stand, so the library gets them as one text.
        When half of ``KEEP`` is full it becomes the older half, from which parts come back as they are met.
        """
        new = distinct.difference(self.known)
        if len(self.known) + len(new) > KEEP // 2:
            self.before, self.known, new = self.known, {}, distinct
        if self.before:
            again = [part for part in new if part in self.before]
            self.known.update(zip(again, map(self.before.__getitem__, again), strict=True))
            new = new.difference(again)
        alone = list(new & first if self.all_bytes else new)
        joined = list(new.difference(alone))
        *each, whole = self.encoder.encode_batch_fast([*alone, "".join(joined)], add_special_tokens=False)
        self.known.update((part, np.array(one.ids, "<u4").tobytes()) for part, one in zip(alone, each, strict=True))
        ids = np.array(whole.ids, "<u4")
        ends = np.cumsum([len(part.encode()) for part in joined])
        stops = (4 * np.searchsorted(np.cumsum(self.length[ids]), ends, "right")).tolist()
        raw = ids.tobytes()
        self.known.update(zip(joined, [raw[a:b] for a, b in zip([0, *stops], stops)], strict=True))
        return [part for part in new if len(part) > LONGEST]

    def decode(self, ids: np.ndarray) -> bytes:
        """The bytes that the ids stand for; characters split over pieces come together again."""
        return b"".join(map(self.piece.__getitem__, ids.tolist()))

    def offsets(self, ids: np.ndarray, raw: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Start and end of each piece in code points; a piece inside a character covers all of it."""
        ends = np.cumsum(self.length[ids])
        starts = ends - self.length[ids]
        lead = (np.frombuffer(raw, np.uint8) & 0xC0) != 0x80
        upto = np.concatenate([[0], np.cumsum(lead)])
        return np.maximum(upto[np.minimum(starts + 1, len(raw))] - 1, 0), upto[ends]


def cut_text(text: str) -> list[str]:
    """Parts of a text whose encodings join to the encoding of the whole."""
    parts = []
    start = 0
    while len(text) - start > CUT:
        at = SAFE_CUT.search(text, start + CUT)
        if at is None:
            break
        parts.append(text[start : at.start()])
        start = at.start()
    if start < len(text):
        parts.append(text[start:])
    return parts


@functools.lru_cache(maxsize=4)
def pieces(rank_file: str) -> BytePieces:
    """The vocabulary of a rank file, once per Python worker."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return BytePieces(rank_file)


def _path(rank_file: str) -> str:
    return rank_file if os.path.sep in rank_file else _tokenizer_assets.path(rank_file)


def encode(df: DataFrame, text: str = "text", rank_file: str = "byte_bpe_multi_50k.tiktoken", packed: bool = False, offsets: bool = True) -> DataFrame:
    """Replace ``text`` by ``ids`` and, if asked for, ``starts`` and ``ends`` (code points).

    ``packed``: ids as little-endian unsigned 32-bit integers in one binary value, else as an array.
    A bare ``rank_file`` names a file of the installed vocabularies, resolved on each executor.
    """

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        own = pieces(_path(rank_file))
        texts = batch.column(text).fill_null("").to_pylist()
        ids = own.encode(texts)
        new = {"ids": pa.array([x.tobytes() for x in ids], pa.binary()) if packed else pa.array([x.astype(np.int32) for x in ids], pa.list_(pa.int32()))}
        if offsets:
            spans = [own.offsets(x, t.encode()) for x, t in zip(ids, texts, strict=True)]
            new |= {"starts": pa.array([s for s, _ in spans], pa.list_(pa.int64())), "ends": pa.array([e for _, e in spans], pa.list_(pa.int64()))}
        return add_columns(batch, {text}, new)

    made = {"ids": T.BinaryType() if packed else T.ArrayType(T.IntegerType())} | ({"starts": T.ArrayType(T.LongType()), "ends": T.ArrayType(T.LongType())} if offsets else {})
    return map_arrow(df, per_batch(step, text), _schema(df, {text}, made))


def decode(df: DataFrame, ids: str = "ids", rank_file: str = "byte_bpe_multi_50k.tiktoken") -> DataFrame:
    """Replace ``ids`` (packed or array; null: none) by ``decoded``, the bytes they stand for."""
    packed = isinstance(df.schema[ids].dataType, T.BinaryType)

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        own = pieces(_path(rank_file))
        column = batch.column(ids)
        values = [np.frombuffer(x or b"", "<u4") for x in column.to_pylist()] if packed else [np.array(x or [], np.int64) for x in column.to_pylist()]
        return add_columns(batch, {ids}, {"decoded": pa.array([own.decode(x) for x in values], pa.binary())})

    return map_arrow(df, per_batch(step, ids if packed else None), _schema(df, {ids}, {"decoded": T.BinaryType()}))


def decode_text(df: DataFrame, ids: str = "ids", rank_file: str = "byte_bpe_multi_50k.tiktoken") -> DataFrame:
    """Like ``decode``, as text: bytes are joined before they are read as UTF-8; broken ones become U+FFFD."""
    return decode(df, ids, rank_file).withColumn("decoded", F.decode("decoded", "UTF-8"))


def _schema(df: DataFrame, drop: set[str], new: dict[str, T.DataType]) -> T.StructType:
    kept = [f for f in df.schema.fields if f.name not in drop and f.name not in new]
    return T.StructType(kept + [T.StructField(n, t) for n, t in new.items()])


def round_trip_digests(df: DataFrame, rank_file: str = "byte_bpe_multi_50k.tiktoken") -> DataFrame:
    """Digests of ids and of decoded bytes for each document."""
    ids = encode(df.select("doc_id", "text"), packed=True, offsets=False, rank_file=rank_file)
    kept = ids.select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), "ids")
    return decode(kept, rank_file=rank_file).select("doc_id", "n_tokens", "ids_sha256", F.sha2("decoded", 256).alias("decoded_sha256"))
