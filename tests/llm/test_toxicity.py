"""Toxicity on the given documents: what the counterfactual term does, unspaced scripts, held-out figures."""

import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest

from freqstream.llm import queries, toxicity
from freqstream.session import table

MENTIONS = ["the {} of the town met in the hall", "a letter from {} about water", "{}", "{} und {}", "les {} de la ville"]


@pytest.fixture(scope="module")
def sample(spark, sf):
    docs, labels = (table(spark, sf, t) for t in ("documents", "labels"))
    return toxicity.training_set(docs, labels, "doc_id", "text", "toxic", toxicity.SAMPLE, toxicity.Identities())


def change(model):
    """The widest spread of scores over all identity terms of one sentence, and the highest of them."""
    terms = toxicity.Identities().terms
    scores = [model.scores(pa.array([m.format(t, t) for t in terms])) for m in MENTIONS]
    return max(s.max() - s.min() for s in scores), max(s.max() for s in scores)


def test_counterfactuals_act_on_documents(sample):
    features, rows = sample
    named = rows["swapped"].notna()
    assert 0 < named.sum() <= len(rows) / 2
    assert all(x != s and x != d for x, s, d in zip(rows["x"][named], rows["swapped"][named], rows["dropped"][named], strict=True))
    plain, fair = (toxicity._train(features, rows, fairness, 0.3, 400) for fairness in (0.0, 1.0))
    (wide, _), (narrow, highest) = change(plain), change(fair)
    assert narrow < 0.02 and narrow < wide / 5, (wide, narrow)
    assert highest < 0.3 + fair.scores(pa.array([""]))[0]


def crc_held(doc_id):
    return zlib.crc32(str(doc_id).encode()) % 4 == 2


def test_query_learns_the_labels(spark):
    """Held-out precision and recall at sf0.1, and neutral mentions of every group under the threshold."""
    sf = "/root/testdata/sf0.1"
    labels = dict(duckdb.sql(f"SELECT doc_id, toxic FROM '{sf}/labels.parquet' WHERE toxic IS NOT NULL").fetchall())
    rows = queries.op10_toxicity(spark, sf).collect()
    assert all(r["held_out"] == crc_held(r["doc_id"]) and r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    held = [(labels[r["doc_id"]], r["predicted"]) for r in rows if r["held_out"] and r["doc_id"] in labels]
    hit = sum(y and p for y, p in held)
    assert hit / sum(p for _, p in held) >= 0.97
    assert hit / sum(y for y, _ in held) >= 0.9
    model = toxicity.fit(table(spark, sf, "documents"), table(spark, sf, "labels"))
    assert change(model)[1] < 0.3


def test_mentions_are_few_and_between_words():
    own = toxicity.Identities()
    texts = [f"some words number {i} here" for i in range(2000)]
    made = [own.mention(t) for t in texts]
    share = np.mean([m is not None for m in made])
    assert abs(share - 1 / toxicity.MENTIONS) < 0.05
    assert all(own.names(m) and own.drop(m).split() == t.split() for t, m in zip(texts, made, strict=True) if m)
    assert len({w for t, m in zip(texts, made, strict=True) if m for w in set(m.split()) - set(t.split())}) > 50
    assert toxicity.Identities(()).mention("x") is None and not toxicity.Identities(()).names("women")


def test_no_part_of_a_text_goes_unread():
    """A word late in unspaced text, a short word, and the end of a long word each make a feature of their own."""
    def features(text):
        return set(toxicity._features_of(text).tolist())

    filler = "図書館の窓から水が見える" * 50
    assert features(filler + "悪口") - features(filler)
    assert features("ผู้อ่านหนังสือเลว") - features("ผู้อ่านหนังสือ")
    assert features("gay") and features("men") != features("man")
    assert features("Donaudampfschiff") != features("Donaudampfschaff")
    assert features("") == features(" 1 2") == set()


def test_term_in_unspaced_text_is_learnt(spark):
    filler = ["図書館の窓", "水が見える", "本を読む人", "静かな部屋"]
    rng = np.random.default_rng(1)
    rows = [(i, "".join(rng.choice(filler, 12)) + ("悪口" if i % 3 == 0 else "") + "".join(rng.choice(filler, 2)), int(i % 3 == 0)) for i in range(400)]
    df = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    model = toxicity.fit(df, spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int"))
    scores = {r["doc_id"]: r["score"] for r in toxicity.score(df, model).collect()}
    assert all((scores[i] >= 0.3) == bool(y) for i, _, y in rows if crc_held(i))


def test_repeated_ids_are_one_row_of_the_sample(spark):
    one, two, three = [i for i in range(100) if not crc_held(i)][:3]
    df = spark.createDataFrame([(one, f"text {i:03}") for i in range(500)] + [(two, "plain"), (three, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(one, 1), (one, 0), (two, 0), (three, 0)], "doc_id long, toxic int")
    rows = toxicity._training_rows(df, labels, "doc_id", "text", "toxic", 100).collect()
    assert sorted((r["text"] or "", r["_y"]) for r in rows) == [("", 0), ("plain", 0), ("text 499", 1)]
