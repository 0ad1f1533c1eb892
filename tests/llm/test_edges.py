"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns for every operator and stage."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from freqstream.llm import bpe, line_dedup, multiset_fingerprint, packing, secret_scan, simhash, token_counts, toxicity, url_filter
from freqstream.session import table

LONG = "word " * 60_000
ROWS = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, "a b\nc", "en", None, 5), (4, "same text", "de", "s", 9), (4, "same text", "de", "s", 9), (5, LONG, "fr", "s", len(LONG)), (None, "no id\n\n", "en", "s", 7), (6, "same text", None, "s", 9)]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
CLASHES = ["_doc", "_row", "_all", "_lines", "_drops", "_salt", "_hash", "ids", "spans", "score", "fp", "component_id", "length", "bucket", "n_tokens", "n_bytes", "n_lines", "n_dropped", "decoded", "starts", "ends", "fingerprint", "host", "path", "rule", "verdict", "_key", "_range", "_text", "_id", "_pos", "_k1", "_k2", "pos", "_y", "batch_id", "a.b", "x`y", "doc_id.text"]


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.createDataFrame(ROWS, SCHEMA)
    return df.repartition(3).select("*", *[F.lit(i).alias(c) for i, c in enumerate(CLASHES)])


OPERATORS = {
    "bpe": lambda d: bpe.decode(bpe.encode(d, packed=True)),
    "bpe_arrays": lambda d: bpe.decode_text(bpe.encode(d)),
    "token_counts": token_counts.count_tokens,
    "line_dedup": lambda d: line_dedup.drop_common_lines(d, threshold=2),
    "packing": lambda d: packing.pack(packing.byte_lengths(d)),
    "secret_scan": lambda d: secret_scan.scan(d, redact="[x]"),
    "url_filter": lambda d: url_filter.judge(d.withColumn("url", F.concat(F.lit("http://a.com/"), "text")), d.sparkSession.createDataFrame([("a.com", "/same", "block")], "host string, path string, verdict string")),
    "simhash": simhash.near_duplicates,
    "multiset_fingerprint": multiset_fingerprint.compare_with_edits,
    "multiset_plain": multiset_fingerprint.fingerprints,
}


def test_url_filter_without_rules_and_with_long_urls(spark):
    long = "http://" + "a." * 20_000 + "com/" + "p" * 500_000
    urls = spark.createDataFrame([(1, long), (2, "http://a.com/x"), (3, None), (3, None), (None, "://")], "page_id long, url string")
    none = spark.createDataFrame([], "host string, path string, verdict string")
    assert [(r["rule"], r["verdict"]) for r in url_filter.judge(urls, none).collect()] == [(None, "allow")] * 5
    rules = spark.createDataFrame([("com", "/ppp", "block"), ("com", None, "block")], "host string, path string, verdict string").where("path is not null")
    got = [(r["page_id"], r["rule"], len(r["path"])) for r in url_filter.judge(urls, rules).collect()]
    assert sorted(got, key=str) == sorted([(1, "com/ppp", 500_001), (2, None, 2), (3, None, 0), (3, None, 0), (None, None, 0)], key=str)


@pytest.mark.parametrize("name", OPERATORS)
def test_all_rows_come_back(docs, name):
    assert OPERATORS[name](docs).count() == len(ROWS)
    assert OPERATORS[name](docs.limit(0)).count() == 0


def test_defined_results(docs):
    counted = {(r["doc_id"], r["n_bytes"]): r["n_tokens"] for r in token_counts.count_tokens(docs).collect()}
    assert counted[1, 0] == 0 and counted[2, 0] == 0 and counted[5, len(LONG)] == 60_001
    lines = {r["doc_id"]: r for r in line_dedup.drop_common_lines(docs, threshold=2).collect()}
    assert (lines[1]["n_lines"], lines[1]["text"], lines[2]["n_lines"]) == (1, "", 1)
    assert (lines[4]["text"], lines[4]["n_dropped"], lines[6]["n_dropped"]) == ("", 1, 1)
    assert (lines[None]["text"], lines[None]["n_lines"]) == ("no id\n\n", 3)
    groups = {r["doc_id"]: (r["fp"], r["component_id"]) for r in simhash.near_duplicates(docs).collect()}
    assert groups[1] == groups[2] == (0, 1) and groups[4] == groups[6] and groups[4][1] == 4
    prints = {r["doc_id"]: r for r in multiset_fingerprint.compare_with_edits(docs).collect()}
    assert prints[1]["fingerprint"] == prints[2]["fingerprint"] and prints[1]["near_edited"] == 1.0


def test_toxicity_without_labels(spark, docs):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    model = toxicity.fit(docs, none)
    assert {r["score"] < 0.01 for r in toxicity.score(docs, model).collect()} == {True}
    odd = spark.createDataFrame([(None, 1, 1), (3, 1, None), (4, 1, 7), (99, 0, 1)], "doc_id long, quality int, toxic int")
    assert toxicity.score(docs, toxicity.fit(docs, odd)).count() == len(ROWS)
    assert toxicity.score(docs.limit(0), model).count() == 0


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_stages(spark, sf, docs, name):
    stage = dict(corpus_pipeline.STAGES)[name]
    got = stage(spark, docs, sf)
    if name != "packing":
        assert got.columns == corpus_pipeline.COLUMNS
    ids = sorted((r["doc_id"] or -1) for r in got.collect())
    if name == "simhash":
        assert ids == [-1, 1, 3, 4, 5]
    else:
        assert ids == sorted((r[0] or -1) for r in ROWS)
    assert stage(spark, docs.limit(0), sf).count() == 0


def test_one_row_of_each_group_stays(spark, sf):
    """Equal rows, null ids and different texts under one id."""
    long = " ".join(f"w{i}" for i in range(100))
    rows = [(4, "same text")] * 5 + [(None, "same text"), (None, "only here"), (None, "Only  here"), (7, long), (7, long + " more"), (9, "other"), (9, "else"), (None, None)]
    df = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], SCHEMA).repartition(4)
    got = corpus_pipeline.keep_one_of_each_group(spark, df, sf).collect()
    assert sorted((r["doc_id"] or -1, (r["text"] or "").lower().split()[:2]) for r in got) == [(-1, []), (-1, ["only", "here"]), (4, ["same", "text"]), (7, ["w0", "w1"]), (9, ["else"]), (9, ["other"])]


def test_pipeline_against_brute_force(spark, sf):
    import itertools

    import pyarrow as pa
    from test_near_copies import jaccard

    docs = table(spark, sf, "documents")
    model = toxicity.fit(docs, table(spark, sf, "labels"))
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    scores = model.scores(pa.array(list(texts.values())))
    texts = {i: t for (i, t), s in zip(texts.items(), scores, strict=True) if s < 0.3}
    key = lambda line: line.strip(" \t\n\v\f\r").translate({c: c + 32 for c in range(65, 91)})
    seen: dict[str, set] = {}
    for i, t in texts.items():
        for line in t.split("\n"):
            seen.setdefault(key(line), set()).add(i)
    common = {k for k, ids in seen.items() if k and len(ids) >= 10}
    texts = {i: "\n".join(x for x in t.split("\n") if key(x) not in common) for i, t in texts.items()}
    root = {i: i for i in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(texts), 2):
        x, y = texts[a].split(), texts[b].split()
        near = not x and not y if not x or not y else 0.5 <= len(x) / len(y) <= 2 and jaccard(texts[a], texts[b]) >= corpus_pipeline.NEAR
        if near:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    texts = {i: t for i, t in texts.items() if find(i) == i}
    spans = {r["doc_id"]: sorted((s["start"], s["end"]) for s in r["spans"]) for r in secret_scan.scan(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    lengths = {}
    for i, t in texts.items():
        out, done = [], 0
        for a, b in spans[i]:
            if a >= done:
                out += [t[done:a], corpus_pipeline.MARK]
            done = max(done, b)
        lengths[i] = len("".join([*out, t[done:]]).encode())
    assert {r["doc_id"]: r["length"] for r in corpus_pipeline.run(spark, sf).collect()} == lengths
