"""Secret scans: fixed patterns, and probabilistic automata inferred from labelled credentials.

Base spans come from three patterns.  The method then adds spans: labelled credentials of each format form
a prefix tree with visit counts; states whose outgoing frequencies agree under a Hoeffding bound are merged
(red states are final, blue ones are tried against them, otherwise promoted), which leaves one small
probabilistic automaton per format over classes, one over its lengths, and one for ordinary tokens.  Every candidate of a text is scored by the
log-likelihood ratio of its best format against ordinary tokens (their automaton, or a chain over classes where
it has no path).  Candidates are the base spans, which stay whatever their score, and all parts of runs of
credential characters between separators (all but letters and digits); parts over the threshold that touch no
base span become ``format`` spans, the best ones where they overlap.

Characters enter the automata as classes (digit, a-f, g-z, A-F, G-Z; punctuation as itself), since a format
is a shape and not a value.  A part is a candidate whatever its characters, if it is as long as the shortest
labelled credential (20 characters by default).  Unless given, the labelled credentials are generated from
publicly documented key shapes with a fixed seed, so the model is the same for every corpus and costs no pass over it.

Defined cases: null text counts as empty and has no spans; spans are code points with exclusive ends; equal
rows get equal spans; texts of any length are scanned whole; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import hashlib
import math
import random
import re
import string
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .arrow import add_columns, map_arrow, per_batch, text_bytes
from .bpe import _schema

KINDS = ("assign", "access", "hex", "format")
# The base patterns and the least length of what they must find.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_LEAST = 12
# Texts without a match of these have no base span of the kind; the Arrow library scans them faster.
ASSIGN_HINT = r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]"
#: Least log-likelihood ratio of a format span.
THRESHOLD = 12.0


# ---- probabilistic automata -------------------------------------------------------------------------


def symbols(text: str) -> str:
    """The class of each character."""
    return text.translate(_CLASS)


_CLASS = {ord(c): k for k, chars in (("0", string.digits), ("f", "abcdef"), ("z", "ghijklmnopqrstuvwxyz"), ("F", "ABCDEF"), ("Z", "GHIJKLMNOPQRSTUVWXYZ")) for c in chars}


class Automaton:
    """States with visit, end and transition counts; inferred by merging a prefix tree."""

    def __init__(self, words: Iterable[str], alpha: float = 0.05):
        self.visits, self.ends, self.steps = [0], [0], [{}]
        for word in words:
            self._add(symbols(word))
        self.spread = math.sqrt(0.5 * math.log(2 / alpha))
        self._merge_states()
        self._compact()

    def _add(self, word: str) -> None:
        at = 0
        self.visits[0] += 1
        for c in word:
            to = self.steps[at].get(c)
            if to is None:
                to = len(self.steps)
                self.steps[at][c] = to
                self.visits.append(0)
                self.ends.append(0)
                self.steps.append({})
            at = to
            self.visits[at] += 1
        self.ends[at] += 1

    def _differ(self, a: int, na: int, b: int, nb: int) -> bool:
        return abs(a / na - b / nb) > self.spread * (1 / math.sqrt(na) + 1 / math.sqrt(nb))

    def _compatible(self, red: int, blue: int) -> bool:
        open_pairs = [(red, blue)]
        while open_pairs:
            a, b = open_pairs.pop()
            na, nb = self.visits[a], self.visits[b]
            if self._differ(self.ends[a], na, self.ends[b], nb):
                return False
            sa, sb = self.steps[a], self.steps[b]
            for c in sa.keys() | sb.keys():
                fa, fb = (self.visits_through(a, c), self.visits_through(b, c))
                if self._differ(fa, na, fb, nb):
                    return False
                if c in sa and c in sb:
                    open_pairs.append((sa[c], sb[c]))
        return True

    def visits_through(self, state: int, symbol: str) -> int:
        """How often a word left ``state`` by ``symbol``."""
        return self.through[state].get(symbol, 0)

    def _fold(self, red: int, blue: int) -> None:
        """Add the tree below ``blue`` to ``red``."""
        open_pairs = [(red, blue)]
        while open_pairs:
            a, b = open_pairs.pop()
            self.visits[a] += self.visits[b]
            self.ends[a] += self.ends[b]
            for c, n in self.through[b].items():
                self.through[a][c] = self.through[a].get(c, 0) + n
            for c, to in self.steps[b].items():
                if c in self.steps[a]:
                    open_pairs.append((self.steps[a][c], to))
                else:
                    self.steps[a][c] = to

    def _merge_states(self) -> None:
        self.through = [{c: self.visits[to] for c, to in s.items()} for s in self.steps]
        red, is_red = [0], {0}
        while True:
            blue = [(self.visits[to], r, c, to) for r in red for c, to in self.steps[r].items() if to not in is_red]
            if not blue:
                return
            _, parent, symbol, state = max(blue, key=lambda x: (x[0], -x[3]))
            for r in red:
                if self._compatible(r, state):
                    self.steps[parent][symbol] = r
                    self._fold(r, state)
                    break
            else:
                red.append(state)
                is_red.add(state)

    def _compact(self) -> None:
        """Log-probabilities of the reachable states only."""
        number, order = {0: 0}, [0]
        for state in order:
            for to in self.steps[state].values():
                if to not in number:
                    number[to] = len(order)
                    order.append(to)
        #: Steps and ends of each state, and its steps given that the word goes on.
        self.moves, self.onward = [], []
        for state in order:
            n = sum(self.through[state].values()) + self.ends[state]
            on = sum(self.through[state].values())
            self.moves.append(({c: (number[to], math.log(self.through[state][c] / n)) for c, to in self.steps[state].items()}, math.log(self.ends[state] / n) if self.ends[state] else -math.inf))
            self.onward.append({c: (number[to], math.log(self.through[state][c] / on)) for c, to in self.steps[state].items()})
        del self.visits, self.ends, self.steps, self.through

    def log_likelihood(self, classes: str) -> float:
        """Log-probability of a class string; minus infinity where the automaton has no such path."""
        at, total = 0, 0.0
        for c in classes:
            step = self.moves[at][0].get(c)
            if step is None:
                return -math.inf
            at, p = step
            total += p
        return total + self.moves[at][1]


def default_credentials(each: int = 120, seed: int = 7) -> dict[str, list[str]]:
    """Labelled examples: documented public key shapes, and ordinary tokens under ``ordinary``."""
    rng = random.Random(seed)
    word = string.ascii_letters + string.digits

    def draw(alphabet: str, n: int) -> str:
        return "".join(rng.choices(alphabet, k=n))

    shapes = {
        "source_host": lambda: "ghp_" + draw(word, 36),
        "payment": lambda: "sk_live_" + draw(word, rng.randint(24, 34)),
        "chat": lambda: f"xoxb-{draw(string.digits, 12)}-{draw(string.digits, 12)}-{draw(word, 24)}",
        "cloud": lambda: "AIza" + draw(word + "_-", 35),
        "access_key": lambda: "AKIA" + draw(string.ascii_uppercase + string.digits, 16),
        "hex_key": lambda: draw("0123456789abcdef", rng.choice((32, 40, 64))),
        "secret_key": lambda: draw(word + "/+", 40),
        "web_token": lambda: f"eyJ{draw(word, rng.randint(17, 60))}.eyJ{draw(word + '-_', rng.randint(30, 200))}.{draw(word + '-_', 43)}",
    }
    out = {k: [f() for _ in range(each)] for k, f in shapes.items()}
    vowels, rest = "aeiou", "bcdfghklmnprstvw"

    def name() -> str:
        return "".join(rng.choice(rest) + rng.choice(vowels) for _ in range(rng.randint(1, 5)))

    def digits(low: int, high: int) -> str:
        return draw(string.digits, rng.randint(low, high))

    plain = [
        lambda: name() + name() + digits(1, 4),
        lambda: f"{name()}-{name()}-{digits(1, 4)}",
        lambda: f"{name()}_{name()}_{digits(1, 6)}",
        lambda: f"www.{name()}.{rng.choice(('com', 'org', 'net'))}/{name()}/{digits(1, 4)}",
        lambda: f"{name()}/{name()}{digits(1, 3)}.{rng.choice(('html', 'txt', 'png'))}",
        lambda: name().capitalize() + name().capitalize() + digits(1, 3),
        lambda: f"{digits(4, 4)}-{digits(2, 2)}-{digits(2, 2)}T{digits(2, 2)}",
        lambda: f"{name()}.{name()}{digits(1, 4)}",
        lambda: f"{digits(1, 2)}.{digits(1, 2)}.{digits(1, 3)}-{name()}",
        lambda: "".join(name() for _ in range(rng.randint(1, 6))),
        lambda: "".join(name() for _ in range(rng.randint(1, 4))).capitalize() + rng.choice(("", ".", "-", "=")),
        lambda: "".join(name().capitalize() for _ in range(rng.randint(2, 5))),
        lambda: "_".join(name() for _ in range(rng.randint(2, 5))).upper(),
        lambda: digits(6, 24),
        lambda: rng.choice("=-_.+/") * rng.randint(4, 40),
    ]
    out["ordinary"] = [rng.choice(plain)() for _ in range(each * 20)]
    return out


class Chain:
    """Log-probabilities of class strings by pairs of neighbours, every pair being possible."""

    def __init__(self, words: Iterable[str]):
        counts: dict[str, dict[str, int]] = {}
        self.seen = {"$"}
        for word in words:
            classes = symbols(word)
            self.seen |= set(classes)
            for c, d in zip("^" + classes, classes + "$", strict=True):
                counts.setdefault(c, {})[d] = counts.get(c, {}).get(d, 0) + 1
        size = len(self.seen) + 1
        self.none = -math.log(size)
        self.logs = {c: ({d: math.log((n + 0.5) / (sum(to.values()) + 0.5 * size)) for d, n in to.items()}, math.log(0.5 / (sum(to.values()) + 0.5 * size))) for c, to in counts.items()}

    def step(self, c: str, d: str) -> float:
        known = self.logs.get(c)
        return self.none if known is None else known[0].get(d, known[1])

    def sums(self, classes: str) -> list[float]:
        """Running sums over the neighbours of a string."""
        out = [0.0]
        for c, d in zip(classes, classes[1:], strict=False):
            out.append(out[-1] + self.step(c, d))
        return out


class Format:
    """One format: an automaton over classes, given that the token goes on, and one over lengths.

    A prefix tree over classes thins out after a few random characters and then says nothing of lengths; the
    tree over lengths alone does.
    """

    def __init__(self, words: list[str]):
        self.classes, self.lengths = Automaton(words), Automaton("0" * len(w) for w in words)
        self.shortest = min(map(len, words))
        self._known: list[float] = []
        self._at: int | None = 0

    def length(self, n: int) -> float:
        """Log-probability of a length; none is shorter than the shortest labelled word."""
        while len(self._known) <= n and self._at is not None:
            steps, end = self.lengths.moves[self._at]
            before = self._sum if self._known else 0.0
            self._known.append(before + end)
            self._at, p = steps.get("0", (None, 0.0))
            self._sum = before + p
        return self._known[n] if self.shortest <= n < len(self._known) else -math.inf

    def log_likelihood(self, classes: str) -> float:
        at, total = 0, self.length(len(classes))
        for c in classes:
            step = self.classes.onward[at].get(c)
            if step is None:
                return -math.inf
            at, total = step[0], total + step[1]
        return total


class FormatModel:
    """One automaton per labelled format; scores are log-likelihood ratios against ordinary tokens."""

    def __init__(self, labelled: dict[str, list[str]]):
        self.ordinary, self.chain = Automaton(labelled["ordinary"]), Chain(labelled["ordinary"])
        self.formats = {k: Format(v) for k, v in labelled.items() if k != "ordinary"}
        self.least = max(1, min((a.shortest for a in self.formats.values()), default=1))

    def classify(self, token: str) -> tuple[str | None, float | None]:
        """The format that a whole token is most likely of, and its score; None where no format has a path."""
        classes = symbols(token)
        best = max(((a.log_likelihood(classes), k) for k, a in self.formats.items()), default=(-math.inf, ""))
        if best[0] == -math.inf:
            return None, None
        chain = self.chain.sums(classes)
        plain = self.chain.step("^", classes[0]) + chain[-1] + self.chain.step(classes[-1], "$") if classes else 0.0
        return best[1], best[0] - max(self.ordinary.log_likelihood(classes), plain)

    def score(self, token: str) -> float:
        found = self.classify(token)[1]
        return -math.inf if found is None else found

    def parts(self, token: str, threshold: float) -> list[tuple[int, int, str, float]]:
        """The best parts ``(start, end, format, score)`` that do not overlap, by score and then from the left; a
        part begins after a separator or at the start, and ends before one or at the end."""
        return self._parts(symbols(token), threshold)

    @functools.lru_cache(maxsize=1 << 16)  # noqa: B019 - models are few and live as long as their process
    def _parts(self, classes: str, threshold: float) -> list[tuple[int, int, str, float]]:
        n = len(classes)
        cut = [c not in "0fzFZ" for c in classes]
        chain = self.chain.sums(classes)
        found = []
        for a in [0, *(i + 1 for i in range(n - self.least) if cut[i])] if n >= self.least else []:
            best: dict[int, tuple[float, str]] = {}
            for name, format_ in self.formats.items():
                at, total = 0, 0.0
                for b in range(a, n + 1):
                    if (b == n or cut[b]) and (end := format_.length(b - a)) > -math.inf:
                        best[b] = max(best.get(b, (-math.inf, "")), (total + end, name))
                    step = format_.classes.onward[at].get(classes[b]) if b < n else None
                    if step is None:
                        break
                    at, total = step[0], total + step[1]
            for b, (p, name) in best.items():
                plain = self.chain.step("^", classes[a]) + chain[b - 1] - chain[a] + self.chain.step(classes[b - 1], "$")
                if p - plain >= threshold:
                    score = p - max(self.ordinary.log_likelihood(classes[a:b]), plain)
                    if score >= threshold:
                        found.append((-score, a, b, name))
        out: list[tuple[int, int, str, float]] = []
        for score, a, b, name in sorted(found):
            if all(b <= c or d <= a for c, d, _, _ in out):
                out.append((a, b, name, -score))
        return sorted(out)


@functools.lru_cache(maxsize=1)
def default_model() -> FormatModel:
    """The model of the generated credentials, inferred once per process."""
    return FormatModel(default_credentials())


# ---- spans ------------------------------------------------------------------------------------------


def base_spans(text: str, assign: bool = True) -> list[tuple[int, int, int]]:
    """``(start, kind number, end)`` of the base patterns; ``assign`` False where the hint ruled it out."""
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST] if assign else []
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def _table(chars: str) -> np.ndarray:
    out = np.zeros(256, bool)
    out[[ord(c) for c in chars]] = True
    return out


_RUN = _table(string.ascii_letters + string.digits + "+/_.=-")
_HEXED = _table("0123456789abcdef")


def _runs(raw: np.ndarray, offsets: np.ndarray, member: np.ndarray, least: int) -> np.ndarray:
    """``(start, end)`` in bytes of runs of at least ``least`` members; no run crosses a text's end."""
    inside = member[raw]
    before = np.concatenate([[False], inside[:-1]])
    first = offsets[:-1][offsets[:-1] < len(raw)]
    before[first] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.concatenate([inside[1:], [False]])
    last = offsets[1:][offsets[1:] > 0] - 1
    after[last] = False
    ends = np.flatnonzero(inside & ~after) + 1
    long_enough = ends - starts >= least
    return np.stack([starts[long_enough], ends[long_enough]], 1)


def scan(df: DataFrame, text: str = "text", model: FormatModel | None = None, threshold: float = THRESHOLD, redact: str | None = None) -> DataFrame:
    """Add ``spans`` (array of struct kind, start, end, format, score; by start and kind).

    Format and score are those of the likeliest automaton over the span (of ``assign``, over its value), null
    where none has a path.

    ``redact``: also put this in place of every span in ``text``, spans that touch made one.
    """
    model = model or default_model()

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        column = batch.column(text).fill_null("")
        raw, offsets = text_bytes(column)
        hinted = np.asarray(pa.compute.match_substring_regex(column, ASSIGN_HINT), bool) if batch.num_rows else []
        akia = np.asarray(pa.compute.match_substring(column, "AKIA"), bool)
        runs = _runs(raw, offsets, _RUN, model.least)
        hexed = _runs(raw, offsets, _HEXED, 16)
        owner = np.searchsorted(offsets, runs[:, 0], "right") - 1
        touched = set(np.flatnonzero(hinted | akia).tolist()) | set((np.searchsorted(offsets, hexed[:, 0], "right") - 1).tolist()) | set(owner.tolist())
        by_text: dict[int, list[tuple[int, int]]] = {}
        for k, (a, b) in zip(owner.tolist(), runs.tolist(), strict=True):
            by_text.setdefault(k, []).append((a - int(offsets[k]), b - int(offsets[k])))
        spans: list[list[dict]] = [[] for _ in range(batch.num_rows)]
        cleaned = list(column.to_pylist()) if redact is not None else None
        for k in touched:
            value = column[k].as_py()
            base = base_spans(value, bool(hinted[k]))
            found = [(a, j, b, *model.classify(_value(value, a, j, b))) for a, j, b in base]
            if k in by_text:
                found = sorted(found + _format_spans(value, by_text[k], base, model, threshold), key=lambda x: x[:3])
            spans[k] = [{"kind": KINDS[j], "start": a, "end": b, "format": f, "score": p} for a, j, b, f, p in found]
            if cleaned is not None and found:
                cleaned[k] = _redacted(value, [x[:3] for x in found], redact)
        new = {"spans": pa.array(spans, pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("format", pa.string()), ("score", pa.float64())])))}
        if cleaned is not None:
            nulls = batch.column(text).is_null().to_pylist()
            new[text] = pa.array([None if gone else t for t, gone in zip(cleaned, nulls, strict=True)], pa.string())
        return add_columns(batch, set(), new)

    span = T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("format", T.StringType()), T.StructField("score", T.DoubleType())])
    made = {"spans": T.ArrayType(span)} | ({text: T.StringType()} if redact is not None else {})
    return map_arrow(df, per_batch(step, text), _schema(df, set(), made))


def _value(text: str, start: int, kind: int, end: int) -> str:
    """What of a base span the automata score: an assigned value without its name."""
    return ASSIGN.match(text, start, end)[2] if kind == 0 else text[start:end]


def _format_spans(text: str, runs: list[tuple[int, int]], base: list[tuple[int, int, int]], model: FormatModel, threshold: float) -> list[tuple]:
    data = text.encode()
    plain = len(data) == len(text)
    out = []
    for a, b in runs:
        found = model.parts(data[a:b].decode(), threshold)
        first = a if plain or not found else len(data[:a].decode())
        for i, j, name, score in found:
            start, end = first + i, first + j
            if not any(start < e and s < end for s, _, e in base):
                out.append((start, 3, end, name, score))
    return out


def _redacted(text: str, spans: list[tuple[int, int, int]], mark: str) -> str:
    out, done = [], 0
    for start, _, end in spans:
        if start >= done:
            out += [text[done:start], mark]
        done = max(done, end)
    return "".join([*out, text[done:]])


def span_digests(df: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """Counts and digests of the spans of each document; ``scored`` has each span's format and score."""
    kept = scan(df.select(doc, text), text)

    def step(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = [x or [] for x in batch.column("spans").to_pylist()]
        shown = [[f"{s['kind']}:{s['start']}:{s['end']}" for s in x if s["kind"] != "format"] for x in rows]
        new = {f"n_{k}": pa.array([sum(s["kind"] == k for s in x) for x in rows], pa.int64()) for k in KINDS[:3]}
        new["base_sha256"] = pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in shown], pa.string())
        new["spans"] = pa.array([",".join(f"{s['kind']}:{s['start']}:{s['end']}" for s in x) for x in rows], pa.string())
        new["scored"] = pa.array([",".join(f"{s['format']}:{s['score']:.2f}" if s["format"] else "-" for s in x) for x in rows], pa.string())
        return add_columns(batch, {"spans"}, new)

    made = {f"n_{k}": T.LongType() for k in KINDS[:3]} | {"base_sha256": T.StringType(), "spans": T.StringType(), "scored": T.StringType()}
    kept = kept.select(doc, "spans")
    return map_arrow(kept, per_batch(step, None), _schema(kept, {"spans"}, made))
