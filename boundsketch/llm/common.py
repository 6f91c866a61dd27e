"""Helpers shared by the corpus operators."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the cluster names it.

    A local session without the setting gets a temporary folder; a cluster
    without it is refused, because machine-local folders are invisible to other machines.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().getOrElse(None)
    if named:
        return named
    if spark.sparkContext.master != "local" and not spark.sparkContext.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    made = tempfile.mkdtemp(prefix="corpus-shared-")
    spark.sparkContext.setCheckpointDir(f"file://{made}")
    return f"file://{made}"


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder and forget the lineage; survives lost executors."""
    spark = df.sparkSession
    where = shared_dir(spark)
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(where)
    return df.checkpoint(eager=True)


def settle(df: DataFrame) -> DataFrame:
    """``cut`` without the planner's size estimate, for loops of joins.

    A checkpoint keeps the estimate of what it replaces; in a loop such estimates multiply from round to round
    until planning itself takes for ever. The rows are wrapped anew inside the JVM.
    """
    held = cut(df)
    spark = df.sparkSession
    return DataFrame(spark._jsparkSession.createDataFrame(held._jdf.toJavaRDD(), held._jdf.schema()), spark)


@contextmanager
def small_batches(spark: SparkSession, rows: int = 256, size: int = 4 << 20) -> Iterator[None]:
    """Arrow batches of jobs that run inside hold few rows and bytes, so that workers and executors hold few texts at once."""
    limits = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(rows), "spark.sql.execution.arrow.maxBytesPerBatch": str(size)}
    before = {k: spark.conf.get(k, None) for k in limits}
    try:
        for k, v in limits.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate ``value`` once and hand it to ``body``; keeps lambdas from re-evaluating it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def text_of(column: str | Column) -> Column:
    """A text column as a string; null counts as the empty text."""
    return F.coalesce((F.col(column) if isinstance(column, str) else column).cast("string"), F.lit(""))


def ascii_lower(column: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(column, UPPER, LOWER)


def small_slices(batches: Iterator, rows: int = 256) -> Iterator:
    """Arrow batches in short runs, so that few texts are Python objects at once."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
