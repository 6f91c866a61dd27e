"""Readers of structured tables and text logs."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str | None = None, **options) -> DataFrame:
    """parquet, orc, csv, json or text; formats without a schema of their own need one given, so that nothing is inferred by a scan."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def log_range(df: DataFrame, time: str, start: str, end: str) -> DataFrame:
    """Rows of [start, end); comparisons on the bare column, so files and row groups outside are skipped."""
    return df.filter((F.col(time) >= F.lit(start).cast("timestamp_ntz")) & (F.col(time) < F.lit(end).cast("timestamp_ntz")))


def text_log(lines: DataFrame, patterns: Mapping[str, tuple[str, str]], column: str = "value") -> DataFrame:
    """Typed columns from unstructured lines: name -> (pattern with one group, type). No match gives null."""
    return lines.select(*(F.nullif(F.regexp_extract(column, p, 1), F.lit("")).try_cast(kind).alias(n) for n, (p, kind) in patterns.items()))


def json_fields(df: DataFrame, column: str, schema: str) -> DataFrame:
    """The fields of a JSON column as columns."""
    return df.withColumn("__j", F.from_json(column, schema)).select(*df.columns, "__j.*")


def stream(spark: SparkSession, path: str, schema: T.StructType | str, fmt: str = "parquet", files_per_trigger: int | None = None) -> DataFrame:
    """A stream of arriving files."""
    reader = spark.readStream.format(fmt).schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).load(path)
