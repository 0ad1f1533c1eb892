"""Format spans against a slow scorer, and credentials planted in the given texts."""

import math
import random
import re

import duckdb
import pytest

from freqstream.llm import queries, secret_scan

MODEL = secret_scan.default_model()
FORMS = [" {} ", " GITHUB_PAT={} ", " https://a.example.com/v1?key={}&x=1 ", ' "{}", ', " host/{}/x "]


def walk(moves, classes):
    """Log-probability of the steps of one word, by the rules of the automaton, and the state it ends in."""
    at, total = 0, 0.0
    for c in classes:
        if c not in moves[at]:
            return None, -math.inf
        at, p = moves[at][c]
        total += p
    return at, total


def slow_score(token):
    """Format and score of a whole token, every likelihood from the first character on."""
    classes = secret_scan.symbols(token)
    best = (-math.inf, "")
    for name, f in MODEL.formats.items():
        if len(token) < f.shortest:
            continue
        at, lengths = walk([m for m, _ in f.lengths.moves], "0" * len(token))
        _, shape = walk(f.classes.onward, classes)
        if at is not None:
            best = max(best, (lengths + f.lengths.moves[at][1] + shape, name))
    at, plain = walk([m for m, _ in MODEL.ordinary.moves], classes)
    plain = plain + MODEL.ordinary.moves[at][1] if at is not None else -math.inf
    chain = sum(MODEL.chain.step(c, d) for c, d in zip("^" + classes, classes + "$", strict=True))
    return best[0] - max(plain, chain), best[1] if best[0] > -math.inf else None


def slow_spans(text, base):
    out = []
    for run in re.finditer(r"[A-Za-z0-9+/_.=-]+", text):
        marks = [run.start() - 1, *(i for i in range(run.start(), run.end()) if not text[i].isalnum()), run.end()]
        cuts = sorted({(a, b) for a in [run.start(), *(m + 1 for m in marks)] for b in [*marks, run.end()] if b - a >= MODEL.least})
        scored = sorted(((-slow_score(text[a:b])[0], a, b) for a, b in cuts), key=lambda x: x)
        taken = []
        for score, a, b in scored:
            if -score >= secret_scan.THRESHOLD and all(b <= c or d <= a for c, d in taken):
                taken.append((a, b))
        out += [(a, 3, b) for a, b in taken if all(b <= s or e <= a for s, _, e in base)]
    return out


@pytest.fixture(scope="module")
def planted(sf):
    """Texts of the given table with one fresh credential each, in five kinds of surroundings."""
    texts = [t for (t,) in duckdb.sql(f"SELECT text FROM '{sf}/documents.parquet' WHERE text IS NOT NULL ORDER BY doc_id").fetchall()]
    fresh = [(k, w) for k, words in secret_scan.default_credentials(each=25, seed=99).items() if k != "ordinary" for w in words]
    rng, out = random.Random(12), []
    for i, (kind, key) in enumerate(fresh):
        text = texts[i % len(texts)][:4000]
        cut = text.find(" ", rng.randrange(len(text) + 1))
        out.append((i, text[:cut] + FORMS[i % len(FORMS)].format(key) + text[cut:] if cut >= 0 else text + FORMS[0].format(key), kind, key))
    return out


def test_spans_equal_a_slow_scorer(spark, planted):
    df = spark.createDataFrame([r[:2] for r in planted], "doc_id long, text string")
    got = {r["doc_id"]: r["spans"] for r in secret_scan.scan(df).collect()}
    for i, text, _, _ in planted:
        base = secret_scan.base_spans(text)
        assert [(s["start"], secret_scan.KINDS.index(s["kind"]), s["end"]) for s in got[i]] == sorted(base + slow_spans(text, base))
        for s in got[i]:
            token = text[s["start"] : s["end"]]
            score, name = slow_score(secret_scan.ASSIGN.fullmatch(token)[2] if s["kind"] == "assign" else token)
            assert s["format"] == name and (name is None or s["score"] == pytest.approx(score))


def test_planted_credentials_are_found_and_little_else(spark, planted, sf):
    df = spark.createDataFrame([r[:2] for r in planted], "doc_id long, text string")
    got = {r["doc_id"]: r for r in secret_scan.scan(df, redact="[x]").collect()}
    caught = [key not in got[i]["text"] for i, _, _, key in planted]
    assert sum(caught) / len(caught) >= 0.97
    named = [any(s["format"] == kind and s["score"] >= secret_scan.THRESHOLD for s in got[i]["spans"]) for i, _, kind, _ in planted]
    assert sum(named) / len(named) >= 0.85
    own = queries.op5_secret_scan(spark, "/root/testdata/sf0.01").collect()
    assert sum(r["spans"].count("format:") for r in own) <= 1
    for r in own:
        spans, scored = (r[c].split(",") if r[c] else [] for c in ("spans", "scored"))
        assert len(spans) == len(scored)
    assert any("hex_key:" in r["scored"] for r in own)


def test_lengths_are_learnt():
    f = MODEL.formats
    assert f["source_host"].length(40) == 0 and f["source_host"].length(39) == f["source_host"].length(41) == -math.inf
    assert {n for n in range(100) if f["hex_key"].length(n) > -math.inf} == {32, 40, 64}
    assert MODEL.classify("")[0] is None and MODEL.classify("word") == (None, None)
