"""Group profiles, sparsity and histograms."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.hoeffding import size
from ..spec import ErrorTarget


def finite(df: DataFrame, x: str) -> DataFrame:
    """Refuse NaN and infinities in floating-point columns."""
    if df.schema[x].dataType.typeName() not in ("double", "float"):
        return df
    wrong = F.isnan(x) | (F.abs(F.col(x)) == float("inf"))
    return df.withColumn(x, F.when(wrong, F.raise_error(F.lit("values must be finite"))).otherwise(F.col(x)))


def groups(df: DataFrame, keys: Sequence[str], x: str, min_rows: int | None = None, max_rows: int | None = None) -> DataFrame:
    """keys, rows (all), n (not null), nulls, lo, hi, total, mean; groups outside the interest thresholds go.

    One hash aggregation; only partial sums are shuffled.
    """
    p = finite(df, x).groupBy(*keys).agg(F.count("*").alias("rows"), F.count(x).alias("n"), F.min(x).alias("lo"), F.max(x).alias("hi"), F.sum(x).alias("total"))
    p = p.withColumn("nulls", F.col("rows") - F.col("n")).withColumn("mean", F.try_divide(F.col("total").cast("double"), F.col("n")))
    if min_rows is not None:
        p = p.filter(F.col("n") >= min_rows)
    if max_rows is not None:
        p = p.filter(F.col("n") <= max_rows)
    return p


def merge(profiles: DataFrame, keys: Sequence[str]) -> DataFrame:
    """One profile of several that were united, such as those of parts of a table."""
    p = profiles.groupBy(*keys).agg(F.sum("rows").alias("rows"), F.sum("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("total").alias("total"))
    return p.withColumn("nulls", F.col("rows") - F.col("n")).withColumn("mean", F.try_divide(F.col("total").cast("double"), F.col("n")))


def with_target(profile: DataFrame, target: ErrorTarget) -> DataFrame:
    """Add the absolute error of each group, and drop groups without values."""
    return profile.filter("n > 0").withColumn("eps", target.column(F.col("mean")))


def sparsity(df: DataFrame, keys: Sequence[str], x: str, target: ErrorTarget, head_share: float = 0.1) -> DataFrame:
    """Uniform sample size and rate per group, and the share of rows in the head, the lowest ``head_share`` of the range."""
    p = with_target(groups(df, keys, x), target)
    p = p.withColumn("n_uniform", size("lo", "hi", "n", "eps", target.delta))
    limits = p.select(*keys, F.col("lo").alias("__lo"), F.col("hi").alias("__hi"))
    head = df.join(limits, list(keys)).filter(F.col(x) <= F.col("__lo") + head_share * (F.col("__hi") - F.col("__lo"))).groupBy(*keys).agg(F.count("*").alias("head_rows"))
    joined = p.join(head, list(keys), "left")
    return joined.select(*keys, "n", "n_uniform", (F.col("n_uniform") / F.col("n")).alias("uniform_rate"), (F.coalesce("head_rows", F.lit(0)) / F.col("n")).alias("head_share"))


def histogram(df: DataFrame, x: str, bins: int, keys: Sequence[str] = ()) -> DataFrame:
    """keys, bin (from 0), rows, lo, hi: ``bins`` equal cells of each group's range."""
    p = groups(df, keys, x).select(*keys, F.col("lo").alias("__lo"), F.col("hi").alias("__hi"))
    joined = df.filter(F.col(x).isNotNull()).join(p, list(keys)) if keys else df.filter(F.col(x).isNotNull()).crossJoin(p)
    cell = F.when(F.col("__hi") == F.col("__lo"), 0).otherwise(F.least(F.lit(bins - 1), F.floor((F.col(x) - F.col("__lo")) * bins / (F.col("__hi") - F.col("__lo"))))).cast("int")
    return joined.groupBy(*keys, cell.alias("bin")).agg(F.count("*").alias("rows"), F.min(x).alias("lo"), F.max(x).alias("hi"))


def head_curve(df: DataFrame, keys: Sequence[str], x: str) -> DataFrame:
    """Cumulative share of rows by distinct value, for the long-tail picture."""
    counts = df.groupBy(*keys, x).agg(F.count("*").alias("rows"))
    w = W.partitionBy(*keys)
    return counts.withColumn("cum_share", F.sum("rows").over(w.orderBy(x)) / F.sum("rows").over(w))
