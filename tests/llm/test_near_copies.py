"""Near copies of the pipeline's stage against exact similarity."""

import itertools
import random

import pytest

import corpus_pipeline
from freqstream.llm import near_copies
from freqstream.session import materialize


def jaccard(a, b, words=5):
    x, y = ({tuple(p[i : i + words]) for i in range(max(1, len(p) - words + 1))} for p in (a.lower().split(), b.lower().split()))
    return len(x & y) / len(x | y)


def planted(rng, n=60):
    """Texts, and copies of each with one to six words changed."""
    texts = []
    for _ in range(n):
        words = [f"w{rng.randrange(3000)}" for _ in range(200)]
        texts.append(" ".join(words))
        for changes in (1, 2, 3, 4, 6):
            copy = list(words)
            for at in rng.sample(range(200), changes):
                copy[at] = "changed"
            texts.append(" ".join(copy))
    return texts


def least_of_each(texts):
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(range(len(texts)), 2):
        if a // 6 == b // 6 and jaccard(texts[a], texts[b]) >= corpus_pipeline.NEAR:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return [i for i in range(len(texts)) if find(i) == i]


@pytest.fixture(scope="module")
def texts():
    return planted(random.Random(8))


def test_stage_keeps_one_of_planted_near_copies(spark, texts):
    df = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted(r["doc_id"] for r in corpus_pipeline.keep_one_of_each_group(spark, df.repartition(3), "").collect())
    assert got == least_of_each(texts) and len(got) < len(texts) // 3


def test_parts_of_a_large_group_all_meet(spark, texts):
    """Parts far smaller than the loose groups lose no link."""
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    signed, _ = materialize(near_copies.sign(df), "signed")
    roots = {r["node"]: r["root"] for r in near_copies.groups(signed, part=2).collect()}
    first = {}
    for r in sorted(signed.select("doc_id", "_node").collect()):
        first.setdefault(roots.get(r["_node"], r["_node"]), r["doc_id"])
    assert sorted(first.values()) == least_of_each(texts)
