"""The ordinary operators that users of sketches need, as thin typed helpers over the engine's own."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def equi_join(left: DataFrame, right: DataFrame, on: Sequence[str] | Column, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """``strategy``: merge, shuffle_hash or none; broadcasting is left to the engine's size limit."""
    return left.join(right.hint(strategy) if strategy else right, on if isinstance(on, Column) else list(on), how)


def as_of(left: DataFrame, right: DataFrame, keys: Sequence[str], left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last ``value`` at or before its time. One sort per key; no inequality join."""
    a = left.withColumn("__t", F.col(left_time)).withColumn("__side", F.lit(1)).withColumn("__v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(*keys, F.col(right_time).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = W.partitionBy(*keys).orderBy("__t", "__side")
    return both.withColumn(value, F.last("__v", ignorenulls=True).over(w)).filter("__side = 1").drop("__t", "__side", "__v")


def interval_join(points: DataFrame, spans: DataFrame, time: str, start: str, end: str, seconds: int) -> DataFrame:
    """Points within [start, end): an equi-join on time bins, then the exact test. ``seconds``: bin width, about a span's length."""
    at = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    cells = spans.withColumn("__bin", F.explode(F.sequence(at(start), at(end))))
    return points.withColumn("__bin", at(time)).join(cells, "__bin").filter((F.col(time) >= F.col(start)) & (F.col(time) < F.col(end))).drop("__bin")


def top_k(df: DataFrame, keys: Sequence[str], order: Column, k: int) -> DataFrame:
    """The first k rows per key; the limit also applies before the shuffle."""
    return df.withColumn("place", F.row_number().over(W.partitionBy(*keys).orderBy(order))).filter(F.col("place") <= k)


def separated(answers: DataFrame, value: str, err: str, k: int) -> DataFrame:
    """The k largest estimates, each flagged if its interval lies above the next one's."""
    w = W.orderBy(F.col(value).desc())
    nxt = F.lead(F.col(value) + F.col(err)).over(w)
    top = answers.withColumn("separated", F.coalesce(F.col(value) - F.col(err) > nxt, F.lit(True))).withColumn("place", F.row_number().over(w))
    return top.filter(F.col("place") <= k)


def salted_sum(df: DataFrame, keys: Sequence[str], x: str, salts: int = 16) -> DataFrame:
    """A sum in two steps for keys so hot that even partial sums should spread."""
    part = df.withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts))).groupBy(*keys, "__salt").agg(F.sum(x).alias("__s"), F.count("*").alias("__n"))
    return part.groupBy(*keys).agg(F.sum("__s").alias("total"), F.sum("__n").alias("rows"))
