"""Session helpers: shared scratch space, table access, materialisation."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given parquet tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder for cut lineages.

    A cluster names it in ``spark.checkpoint.dir``.  Where that is unset, a temporary folder of this machine is used
    in local mode, in which driver and executors share it; any other master is refused.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    known = getattr(spark.sparkContext, "_freqstream_scratch", None)
    if known is None:
        known = f"file://{tempfile.mkdtemp(prefix='freqstream-')}"
        spark.sparkContext._freqstream_scratch = known
    return known


#: Paths written in each open scope, the innermost last.
_scopes: ContextVar[tuple[list[str], ...]] = ContextVar("scopes", default=())


@contextmanager
def scope(spark: SparkSession) -> Iterator[Callable[[str], None]]:
    """Delete at the end every table that was materialised inside, but for those handed to ``keep``.

    Results must be written or collected before the scope ends.
    """
    paths: list[str] = []
    kept: set[str] = set()
    token = _scopes.set((*_scopes.get(), paths))
    try:
        yield kept.add
    finally:
        _scopes.reset(token)
        for path in paths:
            if path not in kept:
                discard(spark, path)
        for outer in _scopes.get()[-1:]:
            outer += kept


def materialize(df: DataFrame, label: str, replaces: list[str] | None = None) -> tuple[DataFrame, str]:
    """Write ``df`` as a Parquet table in the shared folder and read it back.

    The result has no lineage beyond its files, survives lost executors and costs one compact copy.
    ``replaces`` lists paths of earlier versions that nothing needs any more; they are deleted after the
    new version is committed.
    """
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/tables/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    for paths in _scopes.get()[-1:]:
        paths.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    for old in replaces or []:
        discard(spark, old)
    return out, path


def discard(spark: SparkSession, path: str) -> None:
    """Delete a materialised table by Hadoop's file system, wherever it lies."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
