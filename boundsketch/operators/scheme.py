"""Sampling schemes: numbering, validity, union, reuse, description."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.hoeffding import bound, capacity
from ..spec import SketchSpec
from ..storage import cut
from . import locate, partition, profile


def number(buckets: DataFrame, keys: Sequence[str], delta: float, scheme_id: str = "s") -> DataFrame:
    """Add scheme_id, bucket_id (from 1, by position) and the reservoir capacity (null: keep all)."""
    order = W.partitionBy(*keys).orderBy("lo")
    fit = F.when(F.col("eps") > 0, F.greatest(capacity("lo", "hi", "eps", delta), F.when(F.col("n_target") < F.col("population"), F.col("n_target"))))
    return buckets.withColumn("bucket_id", F.row_number().over(order)).withColumn("capacity", fit).withColumn("scheme_id", F.lit(scheme_id))


def design(df: DataFrame, spec: SketchSpec, scheme_id: str = "s") -> DataFrame:
    """Profile and partition: the first of the two scans. Written once, so every use sees the same buckets."""
    return design_with_groups(df, spec, scheme_id)[0]


def design_with_groups(df: DataFrame, spec: SketchSpec, scheme_id: str = "s") -> tuple[DataFrame, DataFrame]:
    """The scheme and the profile of all groups, both written to the shared folder."""
    groups = cut(profile.groups(df, spec.keys, spec.value))
    return cut(number(buckets_of(df, spec, groups), spec.keys, spec.target.delta, scheme_id)), groups


def buckets_of(df: DataFrame, spec: SketchSpec, groups: DataFrame) -> DataFrame:
    t = profile.with_target(groups, spec.target)
    args, delta = (df, spec.keys, spec.value, t), spec.target.delta
    if spec.rule in ("strict", "cost"):
        buckets = partition.linear_scan(*args, delta, spec.rule, spec.impl, **spec.options)
        buckets = not_worse(buckets, partition.uniform(*args, delta, spec.fpc), spec.keys) if spec.rule == "cost" else buckets
    elif spec.rule == "uniform":
        buckets = partition.uniform(*args, delta, spec.fpc)
    else:
        buckets = {"equal_width": partition.equal_width, "equal_dp": partition.equal_bound_dp, "full_dp": partition.full_dp}[spec.rule](*args, delta, **spec.options)
    return buckets


def not_worse(buckets: DataFrame, one: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Per group, the single bucket instead where it needs fewer rows (rounding can make many buckets dearer)."""
    total = W.partitionBy(*keys)
    both = buckets.withColumn("__one", F.lit(0)).unionByName(one.withColumn("__one", F.lit(1)))
    sums = both.withColumn("__many_n", F.sum(F.when(F.col("__one") == 0, F.col("n_target"))).over(total)).withColumn("__one_n", F.sum(F.when(F.col("__one") == 1, F.col("n_target"))).over(total))
    return sums.filter((F.col("__one") == 1) == (F.col("__one_n") < F.col("__many_n"))).drop("__one", "__many_n", "__one_n")


def check(scheme: DataFrame, df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float) -> DataFrame:
    """Per group: disjoint, covered, linear bound within the target, cost. One pass over collapsed values, each looked up in its cell."""
    values = partition.collapse(df, keys, x, targets)
    order = W.partitionBy(*keys).orderBy("lo")
    own = F.when(F.col("n_target") >= F.col("population"), 0.0).otherwise(bound("lo", "hi", "n_target", delta))
    s = scheme.withColumn("__overlap", F.coalesce(F.col("lo") <= F.lag("hi").over(order), F.lit(False))).withColumn("__own", own)
    per = s.groupBy(*keys).agg((~F.max("__overlap")).alias("disjoint"), (F.sum(F.col("population") * F.col("__own")) / F.sum("population")).alias("linear_bound"), F.sum("population").alias("scheme_rows"), F.sum("n_target").alias("cost"))
    b = scheme.select(*keys, "lo", "hi", F.lit(1).alias("bucket_id"))
    held = locate.binned_join(values, b, list(keys), "x").filter("bucket_id IS NOT NULL").groupBy(*keys).agg(F.sum("mult").alias("covered_rows"))
    total = targets.select(*keys, F.col("n").alias("group_rows"), F.col("eps").alias("target"))
    j = total.join(per, list(keys), "left").join(held, list(keys), "left")
    covered = (F.coalesce("covered_rows", F.lit(0)) == F.col("group_rows")) & (F.col("scheme_rows") == F.col("group_rows"))
    return j.select(*keys, F.coalesce("disjoint", F.lit(False)).alias("disjoint"), F.coalesce(covered, F.lit(False)).alias("covered"), F.coalesce(F.col("linear_bound") <= F.col("target") * (1 + 1e-12), F.lit(False)).alias("within"), "linear_bound", "cost")


def union(*schemes: DataFrame) -> DataFrame:
    """Schemes of different groups or aggregates in one table; scheme_id tells them apart."""
    out = schemes[0]
    for s in schemes[1:]:
        out = out.unionByName(s, allowMissingColumns=True)
    return out


def describe(scheme: DataFrame, keys: Sequence[str]) -> DataFrame:
    """keys, buckets, rows, sample_rows, widest."""
    return scheme.groupBy(*keys).agg(F.count("*").alias("buckets"), F.sum("population").alias("rows"), F.sum("n_target").alias("sample_rows"), F.max(F.col("hi") - F.col("lo")).alias("widest"))


def pack(scheme: DataFrame, keys: Sequence[str]) -> DataFrame:
    """One row per group with its buckets as an array, for storage."""
    return scheme.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("lo", "hi", "eps", "population", "n_target"))).alias("buckets"))
