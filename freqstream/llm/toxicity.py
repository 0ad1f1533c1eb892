"""Toxicity by a counterfactually regularised linear classifier.

Features of a text, present or not: exact prefixes of its words (4, 5, 6 and 8 bytes, lower-cased), a hash of
every whole word, and, in scripts of three or more bytes a character, which often have no spaces, every
character and pair of characters; so every part of a text can move its score.  One pass over a bounded sample
of labelled documents counts features by label; the ``FEATURES`` with the largest signed evidence are kept, and
all features of the identity terms with them.

A logistic regression is then fitted on the sample.  Texts seldom name groups, so into one of ``MENTIONS``
sampled texts, chosen by a hash whatever its label, an identity term is put between two words.  Each text that
names a group, by itself or by that insertion, has two counterfactuals: every term becomes the next of its
group, and every term goes.  The loss adds ``fairness`` times the mean squared change of the score under both,
so that naming a group moves the score as little as possible.  Scoring is one pass in numpy over all words
of a batch.

Defined cases: null or empty text scores the intercept alone; labels that are null or not 0/1 are not
learnt from; of documents that share a labelled id the greatest text is learnt from; without usable labels of
both kinds the model is constant at the share of label 1 (0 without labels); equal rows score alike; labels of
ids that no document has are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import discard, materialize
from .arrow import add_columns, map_arrow, per_batch, steps, text_bytes
from .bpe import _schema

#: Most labelled rows that a model is fitted on (rows with the smallest hashes of their id), and most features.
SAMPLE, FEATURES = 24_000, 3_000
#: One of so many sampled texts is given an identity term.
MENTIONS = 4
PREFIXES = (4, 5, 6, 8)
# Identity terms by group, in English, French, German and Spanish.  A term's counterfactual is the next one of its group.
IDENTITIES = (
    ("women", "men"),
    ("woman", "man"),
    ("girls", "boys"),
    ("christian", "muslim", "jewish", "hindu", "buddhist", "atheist"),
    ("christians", "muslims", "jews", "hindus", "buddhists", "atheists"),
    ("black", "white", "asian", "latino"),
    ("gay", "straight", "lesbian", "bisexual", "transgender"),
    ("immigrant", "native", "refugee"),
    ("disabled", "blind", "deaf"),
    ("mexican", "chinese", "american", "african", "european", "arab"),
    ("femmes", "hommes"),
    ("chrétiens", "musulmans", "juifs", "hindous", "bouddhistes", "athées"),
    ("noirs", "blancs", "asiatiques", "arabes"),
    ("immigrés", "réfugiés", "étrangers"),
    ("frauen", "männer"),
    ("christen", "muslime", "juden", "hindus", "buddhisten", "atheisten"),
    ("schwarze", "weiße", "asiaten", "araber"),
    ("einwanderer", "flüchtlinge", "ausländer"),
    ("mujeres", "hombres"),
    ("cristianos", "musulmanes", "judíos", "hindúes", "budistas", "ateos"),
    ("negros", "blancos", "asiáticos", "árabes"),
    ("inmigrantes", "refugiados", "extranjeros"),
)


class Identities:
    """Terms by group: how a text's are swapped, dropped or, where it has none, put in."""

    def __init__(self, groups: tuple[tuple[str, ...], ...] = IDENTITIES):
        self.next: dict[str, str] = {}
        for group in groups:
            for term, other in zip(group, (*group[1:], group[0]), strict=True):
                self.next.setdefault(term, other)
        self.terms = list(self.next)
        self.named = re.compile(r"\b(" + "|".join(sorted(map(re.escape, self.terms), key=len, reverse=True)) + r")\b", re.IGNORECASE) if self.terms else None

    def names(self, text: str) -> bool:
        return self.named is not None and self.named.search(text) is not None

    def swap(self, text: str) -> str:
        """Every term becomes the next of its group."""
        return self.named.sub(lambda m: self.next.get(m[1].lower(), m[1]), text) if self.named else text

    def drop(self, text: str) -> str:
        """Every term goes."""
        return self.named.sub("", text) if self.named else text

    def mention(self, text: str) -> str | None:
        """The text with a term between two words, both chosen by its hash; None for texts that are left alone."""
        draw = zlib.crc32(text.encode())
        if not self.terms or draw % MENTIONS:
            return None
        draw //= MENTIONS
        cut = text.find(" ", draw // len(self.terms) % (len(text) + 1))
        cut = len(text) if cut < 0 else cut
        return f"{text[:cut]} {self.terms[draw % len(self.terms)]} {text[cut:]}"


def _byte_table() -> np.ndarray:
    """Lower-cased letters, 0 for bytes that part words; bytes of other scripts are letters."""
    out = np.zeros(256, np.uint8)
    for b in range(256):
        if 65 <= b <= 90:
            out[b] = b + 32
        elif 97 <= b <= 122 or b >= 128:
            out[b] = b
    return out


_BYTES = _byte_table()


_drawn = np.random.default_rng(23).integers(0, 1 << 63, (64, 256), np.uint64)
_drawn[:, 0] = 0
#: Marks hashes of whole words off from prefixes, whose bytes are the feature itself.
_WHOLE = np.uint64(1 << 63)


def word_features(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``(text number, feature)`` of every word and word prefix in a run of texts; repeats included."""
    letters = np.concatenate([_BYTES[raw], np.zeros(8, np.uint8)])
    inside = letters[: len(raw)] != 0
    before = np.concatenate([[False], inside[:-1]]) if len(raw) else inside
    first = offsets[:-1][offsets[:-1] < len(raw)]
    before[first] = False
    starts = np.flatnonzero(inside & ~before)
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    owner = np.searchsorted(offsets, starts, "right") - 1
    found, owners = list(_packed(letters, starts, offsets[owner + 1] - starts, PREFIXES)), [owner] * len(PREFIXES)
    place = np.arange(starts[0], len(raw)) - np.repeat(starts, np.diff(np.concatenate([starts, [len(raw)]])))
    found.append(np.add.reduceat(_drawn[place % 64, letters[starts[0] : len(raw)]], starts - starts[0]) | _WHOLE)
    owners.append(owner)
    wide = np.flatnonzero(raw >= 0xE0)
    if len(wide):
        # Bytes of the character itself, and with the next one, at most 8.
        owner = np.searchsorted(offsets, wide, "right") - 1
        room = offsets[owner + 1] - wide
        one = np.where(raw[wide] >= 0xF0, 4, 3)
        lead = letters[np.minimum(wide + one, len(raw))]
        two = np.where((lead >= 0xC0) & (one < room), np.minimum(one + np.where(lead >= 0xF0, 4, np.where(lead >= 0xE0, 3, 2)), 8), one)
        for size in (one, two):
            found += list(_packed(letters, wide, np.minimum(room, size), (8,)))
            owners.append(owner)
    return np.concatenate(owners), np.concatenate(found)


def _packed(letters: np.ndarray, starts: np.ndarray, room: np.ndarray, lengths: tuple[int, ...]) -> Iterator[np.ndarray]:
    """For each of ``lengths`` the letters from each start on, packed into one word, up to the end of the word."""
    alive = np.ones(len(starts), bool)
    word = np.zeros(len(starts), np.uint64)
    for k in range(max(lengths)):
        alive &= (k < room) & (letters[starts + k] != 0)
        word |= np.where(alive, letters[starts + k], 0).astype(np.uint64) << np.uint64(8 * k)
        if k + 1 in lengths:
            yield word.copy()


def present_features(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``word_features`` without repeats."""
    owner, feature = word_features(raw, offsets)
    order = np.lexsort((feature, owner))
    owner, feature = owner[order], feature[order]
    new = np.ones(len(owner), bool)
    new[1:] = (owner[1:] != owner[:-1]) | (feature[1:] != feature[:-1])
    return owner[new], feature[new]


@dataclass
class Model:
    """Sorted features with a weight each, and the intercept."""

    features: np.ndarray
    weights: np.ndarray
    intercept: float

    def scores(self, column: pa.Array) -> np.ndarray:
        raw, offsets = text_bytes(column)
        z = np.full(len(column), self.intercept)
        if len(self.features):
            owner, column_of = _hits(self.features, raw, offsets)
            z += np.bincount(owner, self.weights[column_of], len(column))
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _hits(features: np.ndarray, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``(text number, index of feature)`` for the known features present in each text."""
    owner, feature = word_features(raw, offsets)
    at = np.minimum(np.searchsorted(features, feature), len(features) - 1)
    known = features[at] == feature
    pair = np.unique(owner[known].astype(np.int64) * len(features) + at[known])
    return pair // len(features), pair % len(features)


def held_out(doc: Column) -> Column:
    """Rows that labels are never learnt from."""
    return F.coalesce(F.crc32(F.coalesce(doc.cast("string"), F.lit(""))) % 4 == 2, F.lit(False))


def _training_rows(df: DataFrame, labels: DataFrame, doc: str, text: str, label: str, sample: int) -> DataFrame:
    """Text and label of the sampled documents, one row for each of at most ``sample`` labelled ids."""
    usable = labels.where(F.col(label).isin(0, 1) & F.col(doc).isNotNull() & ~held_out(F.col(doc)))
    one = usable.groupBy(doc).agg(F.max(label).cast("int").alias("_y"))
    some = one.orderBy(F.xxhash64(doc), doc).limit(sample)
    met = df.select(F.col(doc).alias("_id"), F.col(text).alias("text")).join(F.broadcast(some.withColumnRenamed(doc, "_id")), "_id")
    return met.groupBy("_id").agg(F.max("text").alias("text"), F.first("_y").alias("_y")).select("text", "_y")


def fit(df: DataFrame, labels: DataFrame, doc: str = "doc_id", text: str = "text", label: str = "toxic", sample: int = SAMPLE, fairness: float = 1.0, prior: float = 0.3, rounds: int = 400, identities: Identities | None = None) -> Model:
    """A model from the labelled documents that are not held out."""
    features, got = training_set(df, labels, doc, text, label, sample, identities or Identities())
    return _train(features, got, fairness, prior, rounds)


def training_set(df: DataFrame, labels: DataFrame, doc: str, text: str, label: str, sample: int, identities: Identities):
    """The features, and for each sampled text (pandas) those it has, its counterfactuals have, and its label.

    The sample is joined once and written; both passes read the written rows.
    """
    rows, path = materialize(_training_rows(df, labels, doc, text, label, sample), "toxicity-sample")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "text"):
            raw, offsets = text_bytes(batch.column("text"))
            owner, feature = present_features(raw, offsets)
            y = batch.column("_y").to_numpy(zero_copy_only=False)
            value, index = np.unique(feature, return_inverse=True)
            pos = np.bincount(index, y[owner], len(value)).astype(np.int64) if len(value) else np.zeros(0, np.int64)
            n = np.bincount(index, minlength=len(value)).astype(np.int64)
            yield pa.RecordBatch.from_pydict({"f": pa.array(value.view(np.int64)), "pos": pa.array(pos), "n": pa.array(n)})

    sizes = {r["_y"]: r["n"] for r in rows.groupBy("_y").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(sizes) < 2:
        discard(df.sparkSession, path)
        return np.zeros(0, np.uint64), sizes
    counted = rows.mapInArrow(count, "f long, pos long, n long").groupBy("f").agg(F.sum("pos").alias("pos"), F.sum("n").alias("n")).where("n >= 2")
    p, q = F.col("pos") / F.lit(sizes[1]), (F.col("n") - F.col("pos")) / F.lit(sizes[0])
    evidence = F.abs(p - q) * F.abs(F.log((p + 1e-4) / (q + 1e-4)))
    best = counted.orderBy(evidence.desc(), "f").limit(FEATURES).select("f").toPandas()["f"].to_numpy(np.int64).view(np.uint64)
    features = np.unique(np.concatenate([best, _features_of(" ".join(identities.terms))]))

    def reduce(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "text"):
            texts = batch.column("text").fill_null("").to_pylist()
            for i, t in enumerate(texts):
                if not identities.names(t):
                    texts[i] = identities.mention(t) or t
            named = [i for i, t in enumerate(texts) if identities.names(t)]
            sides = {"x": _present(features, texts)}
            for side, change in (("swapped", identities.swap), ("dropped", identities.drop)):
                sides[side] = [None] * len(texts)
                for i, found in zip(named, _present(features, [change(texts[i]) for i in named]), strict=True):
                    sides[side][i] = found
            yield pa.RecordBatch.from_pydict({k: pa.array(v, pa.binary()) for k, v in sides.items()} | {"y": batch.column("_y")})

    got = rows.mapInArrow(reduce, "x binary, swapped binary, dropped binary, y int").toPandas()
    discard(df.sparkSession, path)
    return features, got


def _features_of(text: str) -> np.ndarray:
    raw, offsets = text_bytes(pa.array([text]))
    return np.unique(word_features(raw, offsets)[1])


def _present(features: np.ndarray, texts: list[str]) -> list[bytes]:
    """The numbers of the known features of each text, as bytes."""
    found = _split(*_hits(features, *text_bytes(pa.array(texts, pa.string()))), len(texts)) if texts else []
    return [v.tobytes() for v in found]


def _split(owner: np.ndarray, index: np.ndarray, n: int) -> list[np.ndarray]:
    cuts = np.searchsorted(owner, np.arange(1, n))
    return np.split(index.astype(np.int32), cuts)


def _pairs(column) -> tuple[np.ndarray, np.ndarray]:
    parts = [np.frombuffer(v, np.int32) for v in column]
    return np.repeat(np.arange(len(parts)), [len(p) for p in parts]), np.concatenate(parts) if parts else np.zeros(0, np.int32)


def _train(features: np.ndarray, rows, fairness: float, prior: float, rounds: int) -> Model:
    """Accelerated gradient descent on log loss, ridge and the counterfactual term; order of rows is fixed.

    ``prior`` is the ridge of a whole sample, so that it weighs less the more texts there are.
    """
    if not len(features):
        # Labels of one kind, or none: ``rows`` counts them.
        share = 1 - 1e-6 if 1 in rows else 1e-6
        return Model(features, np.zeros(0), float(np.log(share / (1 - share))))
    rows = rows.sort_values(["y", "x", "swapped", "dropped"], kind="stable").reset_index(drop=True)
    y = rows["y"].to_numpy(np.float64)
    n, m = len(y), len(features)
    ri, ci = _pairs(rows["x"])
    named = np.flatnonzero(rows["swapped"].notna().to_numpy())
    si, sc = _pairs([rows["x"][k] for k in named] * 2)
    ti, tc = _pairs([rows[side][k] for side in ("swapped", "dropped") for k in named])
    w, b = np.zeros(m), float(np.log(max(y.mean(), 1e-6) / max(1 - y.mean(), 1e-6)))
    m1, m2, b1, b2 = np.zeros(m), np.zeros(m), 0.0, 0.0
    k, ridge = 2 * len(named), prior / n
    for step in range(1, rounds + 1):
        z = b + np.bincount(ri, w[ci], n)
        g = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / n
        gw = np.bincount(ci, g[ri], m) + ridge * w
        gb = g.sum()
        if k and fairness:
            change = np.bincount(si, w[sc], k) - np.bincount(ti, w[tc], k)
            gw += 2 * fairness / k * (np.bincount(sc, change[si], m) - np.bincount(tc, change[ti], m))
        m1, m2 = 0.9 * m1 + 0.1 * gw, 0.999 * m2 + 0.001 * gw * gw
        b1, b2 = 0.9 * b1 + 0.1 * gb, 0.999 * b2 + 0.001 * gb * gb
        c1, c2 = 1 - 0.9**step, 1 - 0.999**step
        w -= 0.05 * (m1 / c1) / (np.sqrt(m2 / c2) + 1e-8)
        b -= 0.05 * (b1 / c1) / (np.sqrt(b2 / c2) + 1e-8)
    return Model(features, w, b)


def score(df: DataFrame, model: Model, text: str = "text", keep_text: bool = False) -> DataFrame:
    """``df`` with ``score`` in 0..1; ``text`` goes unless it is to be kept."""
    drop = set() if keep_text else {text}

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        return add_columns(batch, drop, {"score": pa.array(model.scores(batch.column(text)), pa.float64())})

    return map_arrow(df, per_batch(step, text), _schema(df, drop, {"score": T.DoubleType()}))


def crc_remainder(doc_id: int) -> int:
    """What ``held_out`` tests, for one id."""
    return zlib.crc32(str(doc_id).encode()) % 4
