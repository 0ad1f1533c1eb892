"""A cleaning pipeline over ``documents``: each stage calls one operator and its decisions take effect.

toxicity drops documents that score as toxic; line_dedup rewrites texts without lines that many documents
share; simhash keeps one row, that with the smallest id, of each group of near copies (candidates by
fingerprints and hashed shingles, confirmed by exact Jaccard similarity); secrets puts a mark in
place of every secret; packing, the last, gives each document its length bucket and batch.  Row counts only
fall by what a stage rejects.  Stages treat nulls, empty and long texts, ties, repeated rows and empty tables
as their operators define.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from freqstream.llm import line_dedup, near_copies, packing, secret_scan, toxicity
from freqstream.session import materialize, scope, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
TOXIC_FROM = 0.3
#: Least similarity of near copies.
NEAR = 0.8
#: What stands where a secret was.
MARK = "[secret]"


def _counted(docs: DataFrame) -> DataFrame:
    """The columns of documents, with ``n_chars`` true to the text."""
    return docs.withColumn("n_chars", F.char_length("text").cast("long")).select(*COLUMNS)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs, model, keep_text=True).where(F.col("score") < TOXIC_FROM).select(*COLUMNS)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return _counted(line_dedup.drop_common_lines(docs, threshold=10, shortest=1))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The row with the smallest id of each component of texts with five-word Jaccard similarity of ``NEAR`` or more."""
    return near_copies.one_of_each(docs.select(*COLUMNS), words=5, least=NEAR)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return _counted(secret_scan.scan(docs, redact=MARK))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(packing.byte_lengths(docs))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_lines),
    ("simhash", keep_one_of_each_group),
    ("secrets", redact_secrets),
    ("packing", pack),
]

#: No SQL: toxicity, SimHash and inferred formats are beyond it; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each result written and read again; what a stage writes on its way goes with it."""
    docs = table(spark, sf_dir, "documents")
    old: list[str] = []
    for name, stage in STAGES[:-1]:
        with scope(spark) as keep:
            docs, path = materialize(stage(spark, docs, sf_dir), name, old)
            keep(path)
        old = [path]
    return STAGES[-1][1](spark, docs, sf_dir)
