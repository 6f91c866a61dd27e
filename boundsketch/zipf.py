"""Deterministic Zipf-distributed values with a fixed range and mean."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

RANKS = 1000


def cumulative(z: float, ranks: int = RANKS) -> list[float]:
    weight = np.arange(1, ranks + 1, dtype=float) ** -z
    return (np.cumsum(weight) / weight.sum()).tolist()


def counts(z: float, rows: int = 10_000, ranks: int = RANKS) -> list[int]:
    """Rows at each rank: the inverse of the cumulative distribution at evenly spaced points."""
    points = (np.arange(rows) + 0.5) / rows
    at = np.searchsorted(np.array(cumulative(z, ranks)), points, side="left")
    return np.bincount(np.minimum(at, ranks - 1), minlength=ranks).tolist()


def values(z: float, value_range: int, mean: float = 500.0, rows: int = 10_000, ranks: int = RANKS) -> list[tuple[int, int]]:
    """(value in hundredths, rows): rank 1 lowest, the range fixed, shifted so that the mean is ``mean``."""
    n = counts(z, rows, ranks)
    step = value_range * 100 / (ranks - 1)
    raw = [round(k * step) for k in range(ranks)]
    shift = round(mean * 100 - sum(r * c for r, c in zip(raw, n, strict=True)) / rows)
    return [(r + shift, c) for r, c in zip(raw, n, strict=True) if c]


def frame(spark: SparkSession, z: float, value_range: int, rows: int = 10_000) -> DataFrame:
    """v (long, hundredths), rid: made by the engine from a table of at most RANKS ranks."""
    table = spark.createDataFrame(values(z, value_range, rows=rows), "v long, c int")
    return table.select("v", F.explode(F.sequence(F.lit(0), F.col("c") - 1)).alias("i")).select("v", F.concat_ws("-", F.col("v").cast("string"), F.col("i").cast("string")).alias("rid"))


def sql(z: float, value_range: int, rows: int = 10_000) -> str:
    """The same rows for DuckDB."""
    pairs = ",".join(f"({v},{c})" for v, c in values(z, value_range, rows=rows))
    return f"SELECT v, v::VARCHAR || '-' || i::VARCHAR AS rid FROM (SELECT v, unnest(generate_series(0, c - 1)) AS i FROM (VALUES {pairs}) AS t(v, c))"


def large(spark: SparkSession, z: float, value_range: int, rows: int, groups: int = 5, mean: float = 500.0, ranks: int = RANKS) -> DataFrame:
    """g, v (long, hundredths), rid: any number of rows, each made from its own number; no table of ranks, no shuffle.

    Ranks are whole parts of draws from a power law cut off at ``ranks``; z must exceed 1. The range is fixed and the mean is near ``mean``.
    """
    a, end = z - 1, ranks ** (1 - z)
    expected = sum((k**-a - end) / (1 - end) for k in range(2, ranks + 1))  # of the rank less 1
    step = value_range * 100 / (ranks - 1)
    shift = round(mean * 100 - expected * step)
    u = (F.pmod(F.xxhash64("id"), F.lit(1 << 40)) + 0.5) / float(1 << 40)
    rank = F.floor(F.pow(1 - u * (1 - end), F.lit(-1 / a)))
    return spark.range(rows).select((F.col("id") % groups).cast("int").alias("g"), (F.round((rank - 1) * step) + shift).cast("long").alias("v"), F.col("id").alias("rid"))
