"""Estimates with bounds: averages, counts, sums and functions of them."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hoeffding import bound
from .sketch import Sketch


def bucket_state(sketch: Sketch) -> DataFrame:
    """keys, bucket_id, population, kept, mean, width, own bound (0 if fully kept, at most the width)."""
    keys, delta = list(sketch.spec.keys), sketch.spec.target.delta
    kept = sketch.rows.groupBy(*keys, "bucket_id").agg(F.count("*").alias("kept"), F.avg(F.col(sketch.spec.value).cast("double")).alias("mean"))
    s = sketch.scheme.select(*keys, "bucket_id", "lo", "hi", "population").join(kept, [*keys, "bucket_id"], "left")
    width = F.col("hi") - F.col("lo")
    own = F.when(F.col("kept") >= F.col("population"), 0.0).otherwise(F.least(width, bound("lo", "hi", "kept", delta)))
    return s.withColumn("width", width).withColumn("own", F.coalesce(own, width))


def answers(sketch: Sketch) -> DataFrame:
    """Per group: avg, avg_err (linear), avg_joint, sum, sum_err, count, rows_used, rows_total.

    The linear bound adds bucket bounds by population; the joint bound, the root of the sum of squares, also holds at the same confidence.
    """
    keys = list(sketch.spec.keys)
    n = F.sum("population")
    g = bucket_state(sketch).groupBy(*keys).agg(
        n.alias("rows_total"),
        F.sum("kept").alias("rows_used"),
        (F.sum(F.col("population") * F.col("mean")) / n).alias("avg"),
        (F.sum(F.col("population") * F.col("own")) / n).alias("avg_err"),
        (F.sqrt(F.sum((F.col("population") * F.col("own")) ** 2)) / n).alias("avg_joint"),
    )
    return g.withColumn("sum", F.col("avg") * F.col("rows_total")).withColumn("sum_err", F.col("avg_err") * F.col("rows_total")).withColumn("count", F.col("rows_total")).select(*keys, "avg", "avg_err", "avg_joint", "sum", "sum_err", "count", "rows_used", "rows_total")


def weighted(rows: DataFrame, keys: Sequence[str], x: str, mode: str = "weighted") -> DataFrame:
    """avg, sum and count from the sample rows alone. ``unweighted`` is the ablation: a plain average of unequal rates."""
    v = F.col(x).cast("double")
    average = F.sum(v * F.col("row_weight")) / F.sum("row_weight") if mode == "weighted" else F.avg(v)
    return rows.groupBy(*keys).agg(average.alias("avg"), F.sum(v * F.col("row_weight")).alias("sum"), F.sum("row_weight").alias("count"))


def exact(df: DataFrame, keys: Sequence[str], x: str) -> DataFrame:
    """The full scan."""
    return df.groupBy(*keys).agg(F.avg(F.col(x).cast("double")).alias("exact_avg"), F.sum(x).alias("exact_sum"), F.count(x).alias("exact_count"))


def observed_error(exact_answers: DataFrame, approximate: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys, exact_avg, avg, abs_error, rel_error."""
    j = exact_answers.join(approximate, list(keys))
    error = F.abs(F.col("exact_avg") - F.col("avg"))
    return j.select(*keys, "exact_avg", "avg", error.alias("abs_error"), F.try_divide(error, F.abs("exact_avg")).alias("rel_error"))


@dataclass(frozen=True)
class Interval:
    """A value with certain limits, as columns."""

    value: Column
    lo: Column
    hi: Column

    @staticmethod
    def around(value: Column, err: Column) -> Interval:
        return Interval(value, value - err, value + err)

    def __add__(self, o: Interval) -> Interval:
        return Interval(self.value + o.value, self.lo + o.lo, self.hi + o.hi)

    def __sub__(self, o: Interval) -> Interval:
        return Interval(self.value - o.value, self.lo - o.hi, self.hi - o.lo)

    def __mul__(self, o: Interval) -> Interval:
        c = [a * b for a, b in product((self.lo, self.hi), (o.lo, o.hi))]
        return Interval(self.value * o.value, F.least(*c), F.greatest(*c))

    def __truediv__(self, o: Interval) -> Interval:
        """Unbounded where the denominator may be 0."""
        c = [F.try_divide(a, b) for a, b in product((self.lo, self.hi), (o.lo, o.hi))]
        open_ = (o.lo <= 0) & (o.hi >= 0)
        infinite = F.lit(float("inf"))
        return Interval(F.try_divide(self.value, o.value), F.when(open_, -infinite).otherwise(F.least(*c)), F.when(open_, infinite).otherwise(F.greatest(*c)))


def corners(f: Callable[..., Column], *parts: Interval) -> Interval:
    """A function that is monotone in each argument: its extremes lie at corners of the box."""
    c = [f(*p) for p in product(*((x.lo, x.hi) for x in parts))]
    return Interval(f(*(x.value for x in parts)), F.least(*c), F.greatest(*c))
