"""Lines that many documents share are dropped from all of them, with DataFrame functions only.

A line's key is the line without ASCII white space at its ends and with A-Z lower-cased; it is carried as
two 64-bit hashes of different seeds.  Keys are exploded without their text, the documents of each key
are counted (the exchange is by key *and* document, so a line that stands in a third of all documents is
counted in many tasks), keys at or over the threshold are joined back to the (document, position, key)
rows over a salted key, and each text is put together again from the slices between dropped positions.

Defined cases: a null or empty text is one empty line; empty keys are never dropped; a line repeated
within one document counts once; rows with equal ``doc_id`` are one document for the counts, and null
ids are one document; equal rows are treated alike and all kept; an empty table gives an empty result;
other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .arrow import col

#: Parts over which a very common key's rows are spread when they meet the list of frequent keys.
SALTS = 32
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_BLANK = "\x20\x09\x0a\x0b\x0c\x0d"


def line_key(line: Column) -> Column:
    """The normalised form under which lines are compared."""
    return F.translate(F.btrim(line, F.lit(_BLANK)), _UPPER, _LOWER)


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _keys(df: DataFrame, doc: str, text: str, shortest: int) -> DataFrame:
    """``(doc, row hash, pos, k1, k2)`` of each line whose key is long enough."""
    rows = df.select(F.col(doc).alias("_doc"), F.xxhash64(text).alias("_row"), F.posexplode(F.transform(_lines(F.col(text)), line_key)).alias("_pos", "_key"))
    long_enough = rows.where(F.char_length("_key") >= shortest)
    return long_enough.select("_doc", "_row", "_pos", F.xxhash64("_key").alias("_k1"), F.xxhash64(F.lit(1), "_key").alias("_k2"))


def frequent_keys(keys: DataFrame, threshold: int) -> DataFrame:
    """Keys found in at least ``threshold`` documents."""
    once = keys.select("_k1", "_k2", "_doc").distinct()
    return once.groupBy("_k1", "_k2").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") >= threshold).select("_k1", "_k2")


def drop_common_lines(df: DataFrame, doc: str = "doc_id", text: str = "text", threshold: int = 10, shortest: int = 1) -> DataFrame:
    """``df`` with ``text`` rewritten, and ``n_lines`` (before) and ``n_dropped`` added."""
    keys = _keys(df, doc, text, shortest)
    salts = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_salt")
    frequent = frequent_keys(keys, threshold).select("_k1", "_k2", salts)
    salted = keys.withColumn("_salt", F.pmod(F.xxhash64("_doc", "_pos"), F.lit(SALTS)).cast("int"))
    hits = salted.join(frequent, ["_k1", "_k2", "_salt"], "left_semi")
    drops = hits.groupBy("_doc", "_row").agg(F.sort_array(F.collect_set("_pos")).alias("_drops"))
    rows = df.select(F.struct(*map(col, df.columns)).alias("_all"), F.col(doc).alias("_id"), F.coalesce(F.col(text), F.lit("")).alias("_text"), F.xxhash64(text).alias("_hash"))
    joined = rows.join(drops, F.col("_id").eqNullSafe(F.col("_doc")) & (F.col("_hash") == F.col("_row")), "left")
    lines, gone = F.col("_lines"), F.coalesce(F.col("_drops"), F.array().cast("array<int>"))
    between = F.transform(
        F.sequence(F.lit(0), F.size(gone)),
        lambda i: F.slice(lines, _after(gone, i) + 1, F.when(i < F.size(gone), F.get(gone, i)).otherwise(F.size(lines)) - _after(gone, i)),
    )
    kept = F.when(F.size(gone) == 0, F.col("_text")).otherwise(F.array_join(F.flatten(between), "\n"))
    out = joined.withColumn("_lines", _lines(F.col("_text")))
    columns = [kept.alias(text) if c == text else F.col("_all")[c].alias(c) for c in df.columns if c not in ("n_lines", "n_dropped")]
    return out.select(*columns, F.size(lines).cast("long").alias("n_lines"), F.size(gone).cast("long").alias("n_dropped"))


def _after(gone: Column, i: Column) -> Column:
    """Index just behind the i-th drop, counting from one; 0 before the first."""
    return F.when(i == 0, F.lit(0)).otherwise(F.get(gone, i - 1) + 1)
