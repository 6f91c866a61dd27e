"""Reliable cuts of lineage in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame


def cut(df: DataFrame) -> DataFrame:
    """Written as Parquet in the shared folder and read again: evaluated once, without lineage, and with the size it really has.

    A checkpoint would compute its last stage twice and keep the planner's size estimate of what it replaces; in a loop
    such estimates multiply until planning itself takes for ever.
    """
    spark = df.sparkSession
    path = f"{scratch(spark)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def scratch(spark) -> str:
    """The shared folder for files that a query writes and reads again."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if sc.master != "local" and not sc.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    global _LOCAL
    _LOCAL = _LOCAL or f"file://{tempfile.mkdtemp(prefix='boundsketch-')}"
    return _LOCAL


_LOCAL: str | None = None
