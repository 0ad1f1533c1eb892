"""Credentials joined to other text by separators."""

import pytest

from freqstream.llm import secret_scan

FRESH = secret_scan.default_credentials(each=3, seed=99)
FORMS = ["GITHUB_PAT={}", "export STRIPE={};", "https://a.example.com/v1?key={}", "host/{}", "see {}/", "x={}&y=1", "({}.)"]


@pytest.mark.parametrize("kind", ["source_host", "payment", "cloud", "chat"])
def test_joined_keys_are_found(spark, kind):
    rows = [(i, form.format(key), key) for i, (form, key) in enumerate((f, k) for f in FORMS for k in FRESH[kind])]
    df = spark.createDataFrame(rows, "doc_id long, text string, key string")
    for r in secret_scan.scan(df.withColumnRenamed("key", "made"), redact="[x]").collect():
        assert r["made"] not in r["text"] and "[x]" in r["text"], r


def test_ordinary_words_joined_are_left():
    model = secret_scan.default_model()
    words = FRESH["ordinary"]
    assert sum(bool(model.parts(f"{a}={b}", secret_scan.THRESHOLD)) for a, b in zip(words, words[1:], strict=False)) == 0
