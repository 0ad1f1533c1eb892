"""The streams of the given tables: a total order for each, and what it carries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import ordinal
from ..session import table


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events by event_id, with ``pos``."""
    return ordinal.assign(table(spark, sf_dir, "events"), ["event_id"])


#: What the methods read of lineitem; its other columns only order it.
LINEITEM = ("l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_returnflag")


def lineitem(spark: SparkSession, sf_dir: str, keep: tuple[str, ...] = LINEITEM) -> DataFrame:
    """lineitem by all columns (its keys repeat), with ``pos``; only ``keep`` is written with the positions."""
    df = table(spark, sf_dir, "lineitem")
    return ordinal.assign(df, df.columns, after=lambda d: d.select(*keep))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ordinal.assign(table(spark, sf_dir, "orders"), ["o_orderkey"])


def labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ordinal.assign(table(spark, sf_dir, "labels"), ["doc_id"])


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lower-cased runs of ASCII letters of documents by (doc_id, place): ``(item, pos)``.

    Documents are put in order and their tokens exploded in place, so tokens themselves are never sorted.
    """
    found = F.regexp_extract_all(F.col("text"), F.lit("[A-Za-z]+"), F.lit(0))
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return ordinal.assign(docs, ["doc_id"], after=lambda d: d.select(F.explode(F.transform(found, F.lower)).alias("item")))


def error_bit():
    return F.col("event_type") == "error"


def cents(column: str):
    return F.round(F.col(column) * 100).cast("long")


def hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts of pages by page_id: ``(item, pos)``."""
    df = table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("item"))
    return ordinal.assign(df, ["page_id"])


def roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.col("role").alias("item"))
    return ordinal.assign(df, ["conv_id", "turn"])
