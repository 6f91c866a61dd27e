"""What the sketches are compared with."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.hoeffding import bound
from ..functions.ranks import rank_key
from ..spec import ErrorTarget, SketchSpec
from . import estimate, profile, sketch
from .sketch import Sketch


def uniform(df: DataFrame, spec: SketchSpec, fpc: bool = False) -> Sketch:
    """Error-bounded uniform sampling of each group."""
    return sketch.build(df, replace(spec, rule="uniform", fpc=fpc))


def exact(df: DataFrame, keys: Sequence[str], x: str) -> DataFrame:
    return estimate.exact(df, keys, x)


def online(df: DataFrame, keys: Sequence[str], x: str, row_id: Sequence[str], target: ErrorTarget, checkpoints: int = 20, seed: int = 7, rank_fn: str = "xxhash64") -> DataFrame:
    """Running estimates over rows in random order: the first checkpoint whose bound meets the target.

    keys, rows_read, estimate, bound. Rows are dealt to slices by rank; slices, not rows, are accumulated.
    """
    p = profile.with_target(profile.groups(df, keys, x), target).select(*keys, "n", F.col("lo").cast("double").alias("lo"), F.col("hi").cast("double").alias("hi"), "eps")
    slot = F.pmod(rank_key(row_id, seed, rank_fn) if rank_fn == "xxhash64" else F.conv(F.substring(rank_key(row_id, seed, "md5"), 1, 8), 16, 10).cast("long"), F.lit(checkpoints)).cast("int")
    slices = df.filter(F.col(x).isNotNull()).groupBy(*keys, slot.alias("slot")).agg(F.count("*").alias("m"), F.sum(F.col(x).cast("double")).alias("t"))
    upto = W.partitionBy(*keys).orderBy("slot")
    run = slices.withColumn("rows_read", F.sum("m").over(upto)).withColumn("estimate", F.sum("t").over(upto) / F.sum("m").over(upto)).join(p, list(keys))
    run = run.withColumn("bound", F.when(F.col("rows_read") >= F.col("n"), 0.0).otherwise(bound("lo", "hi", "rows_read", target.delta))).filter(F.col("bound") <= F.col("eps"))
    return run.groupBy(*keys).agg(F.min_by(F.struct("rows_read", "estimate", "bound"), "slot").alias("b")).select(*keys, "b.*")


def poisson_one(seed_column: Column) -> Column:
    """A Poisson(1) draw from a hash, by inversion up to 7."""
    u = (F.pmod(seed_column, F.lit(1 << 30)) + 0.5) / float(1 << 30)
    limits, total, p = [], 0.0, 0.36787944117144233
    for k in range(7):
        total += p
        limits.append(total)
        p /= k + 1
    case = F.lit(7)
    for k in reversed(range(7)):
        case = F.when(u < limits[k], F.lit(k)).otherwise(case)
    return case


def bootstrap(sample: DataFrame, keys: Sequence[str], x: str, row_id: Sequence[str], replicates: int = 50, seed: int = 11, rank_fn: str = "xxhash64") -> DataFrame:
    """keys, avg, std_err, lo, hi of the sample mean, from Poisson-weighted replicates; no guarantee for long tails."""
    e = sample.withColumn("b", F.explode(F.sequence(F.lit(1), F.lit(replicates))))
    draw = rank_key(["b", *row_id], seed, rank_fn)
    e = e.withColumn("w", poisson_one(draw if rank_fn == "xxhash64" else F.conv(F.substring(draw, 1, 8), 16, 10).cast("long")))
    means = e.groupBy(*keys, "b").agg((F.sum(F.col(x).cast("double") * F.col("w")) / F.nullif(F.sum("w"), F.lit(0))).alias("m"))
    return means.groupBy(*keys).agg(F.avg("m").alias("avg"), F.stddev("m").alias("std_err"), F.percentile("m", 0.025).alias("lo"), F.percentile("m", 0.975).alias("hi"))


def budgeted(df: DataFrame, keys: Sequence[str], x: str, total_rows: int, alloc: str = "equal") -> DataFrame:
    """keys, n, n_target: a fixed budget dealt to groups; ``equal``, ``proportional`` or ``two_thirds_power`` of rows x range. No error bound."""
    p = profile.groups(df, keys, x).filter("n > 0").select(*keys, "n", (F.col("hi") - F.col("lo")).cast("double").alias("range"))
    share = {"equal": F.lit(1.0), "proportional": F.col("n").cast("double"), "two_thirds_power": F.pow(F.col("n") * F.col("range"), F.lit(2 / 3))}[alloc]
    p = p.withColumn("__s", share)
    part = p.join(p.agg(F.sum("__s").alias("__t")), how="cross")
    return part.select(*keys, "n", F.greatest(F.lit(1), F.least(F.col("n"), F.floor(total_rows * F.col("__s") / F.col("__t")))).cast("long").alias("n_target"))
