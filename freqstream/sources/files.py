"""Readers and writers around the methods: batch files, file streams, rate streams, sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def read(spark: SparkSession, path: str, form: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """A table of parquet, csv, json or text files; CSV has a header unless told otherwise."""
    reader = spark.read.format(form)
    if form == "csv":
        options = {"header": True} | options
    if schema is not None:
        reader = reader.schema(schema)
    return reader.options(**options).load(path)


def write(df: DataFrame, path: str, form: str = "parquet", mode: str = "error", **options) -> None:
    if form == "csv":
        options = {"header": True} | options
    df.write.format(form).mode(mode).options(**options).save(path)


def file_stream(spark: SparkSession, path: str, schema: StructType | str, form: str = "parquet", files_per_batch: int = 1) -> DataFrame:
    """New files of a folder as minibatches, in order of their time stamps."""
    return spark.readStream.format(form).schema(schema).option("maxFilesPerTrigger", files_per_batch).load(path)


def rate_stream(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def counted_stream(spark: SparkSession, rows_per_batch: int = 1000) -> DataFrame:
    """Rows numbered from 0 (``value``), the same number of them in every minibatch whatever the clock says."""
    return spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_per_batch).load()
