"""Cost and accuracy measures."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Sequence
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.hoeffding import size
from ..functions.ranks import share_of
from ..spec import ErrorTarget, SketchSpec
from . import estimate, locate, partition, profile, sketch
from . import scheme as schemes


def sizes(df: DataFrame, keys: Sequence[str], x: str, target: ErrorTarget, rules: Sequence[str] = ("uniform", "strict", "cost"), impl: str = "arrow") -> DataFrame:
    """keys, rows and the planned sample size of each rule."""
    t = profile.with_target(profile.groups(df, keys, x), target)
    out = t.select(*keys, F.col("n").alias("rows"))
    for rule in rules:
        if rule == "uniform":
            s = t.select(*keys, size("lo", "hi", "n", "eps", target.delta).alias("uniform"))
        else:
            s = partition.linear_scan(df, keys, x, t, target.delta, rule, impl if rule == "strict" else "arrow").groupBy(*keys).agg(F.sum("n_target").alias(rule))
        out = out.join(s, list(keys))
    return out


def sampling_rate(sized: DataFrame, rules: Sequence[str], raw_rows: int | None = None) -> DataFrame:
    """Totals and rates; the base is the rows after predicates, beside it the raw rows if given."""
    s = sized.agg(F.sum("rows").alias("rows"), *(F.sum(r).alias(r) for r in rules))
    out = s.select("rows", *rules, *((F.col(r) / F.col("rows")).alias(f"{r}_rate") for r in rules))
    return out if raw_rows is None else out.withColumn("raw_rows", F.lit(raw_rows))


def reduction(sized: DataFrame, better: str = "strict", worse: str = "uniform") -> DataFrame:
    """How many times smaller, and the share saved."""
    s = sized.agg(F.sum(better).alias("b"), F.sum(worse).alias("w"))
    return s.select((F.col("w") / F.col("b")).alias("factor"), (1 - F.col("b") / F.col("w")).alias("saved"))


def compare_sizes(sized: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Whether stratified sampling is never larger than uniform, by group."""
    return sized.select(*keys, "uniform", "strict", (F.col("strict") <= F.col("uniform")).alias("never_worse"))


def coverage(df: DataFrame, spec: SketchSpec, samples: int) -> DataFrame:
    """keys, samples, within, share: how many of ``samples`` independent sketches meet the target; one job.

    The scheme is designed once; each seed ranks the rows anew. Buckets kept whole have one mean for all seeds. Of the others a row is
    copied only for the seeds in which its rank is near enough to be drawn, and single draws are partial aggregates.
    """
    keys = list(spec.keys)
    on = [*keys, "bucket_id"]
    s, groups = schemes.design_with_groups(df, spec)
    limits = s.select(*on, "n_target", "population")
    placed = locate.assign(df.filter(F.col(spec.value).isNotNull()), s, keys, spec.value).select(*on, F.col(spec.value).cast("double").alias("__v"), *spec.row_id).join(limits, on)
    known = placed.filter("n_target >= population").groupBy(*on, "population").agg(F.avg("__v").alias("m"))
    seeds = F.sequence(F.lit(1), F.lit(samples))
    drawn = placed.filter("n_target < population")
    rank = lambda seed: F.xxhash64(seed, *spec.row_id)
    near = (F.col("n_target") + sketch.DEVIATIONS * F.sqrt(F.col("n_target").cast("double")) + sketch.SPARE) / F.col("population")
    tried = drawn.withColumn("seed", F.explode(F.filter(seeds, lambda k: share_of(rank(k)) <= near))).withColumn("rank", rank(F.col("seed")))
    one = tried.filter("n_target = 1").groupBy("seed", *on, "population").agg(F.min_by("__v", "rank").alias("m"))
    more = tried.filter("n_target > 1").withColumn("place", F.row_number().over(W.partitionBy("seed", *on).orderBy("rank"))).filter("place <= n_target").groupBy("seed", *on, "population").agg(F.avg("__v").alias("m"))
    means = one.unionByName(more).unionByName(known.withColumn("seed", F.explode(seeds)))
    est = means.groupBy("seed", *keys).agg((F.sum(F.col("population") * F.col("m")) / F.sum("population")).alias("est"))
    t = profile.with_target(groups, spec.target).select(*keys, "mean", "eps")
    j = est.join(t, keys).withColumn("ok", F.abs(F.col("est") - F.col("mean")) <= F.col("eps") * (1 + 1e-9))
    return j.groupBy(*keys).agg(F.count("*").alias("samples"), F.count_if("ok").alias("within"), (F.count_if("ok") / F.count("*")).alias("share"))


def tightness(df: DataFrame, spec: SketchSpec) -> DataFrame:
    """Observed error over target, and over the linear and the joint bound."""
    keys = list(spec.keys)
    a = estimate.answers(sketch.build(df, spec))
    t = profile.with_target(profile.groups(df, keys, spec.value), spec.target).select(*keys, "mean", "eps")
    err = F.abs(F.col("avg") - F.col("mean"))
    return a.join(t, keys).select(*keys, (err / F.col("eps")).alias("error_over_target"), F.try_divide("avg_err", "eps").alias("linear_over_target"), F.try_divide("avg_joint", "eps").alias("joint_over_target"))


def metered(spark: SparkSession, run: Callable):
    """(what ``run()`` returns, wall seconds, executors' total run time and bytes read of the jobs it started)."""
    group = f"timed-{uuid.uuid4().hex}"
    spark.sparkContext.setJobGroup(group, "timed run")
    began = time.time()
    try:
        result = run()
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    wall = time.time() - began
    tracker, store = spark.sparkContext.statusTracker(), spark.sparkContext._jsc.sc().statusStore()
    machine = read = 0
    for job in tracker.getJobIdsForGroup(group):
        info = tracker.getJobInfo(job)
        for stage in info.stageIds if info else ():
            try:
                last = store.lastStageAttempt(stage)
            except Exception:  # a skipped stage has no attempt
                continue
            machine += last.executorRunTime()
            read += last.inputBytes()
    return result, {"wall_s": wall, "machine_s": machine / 1000, "bytes": read}


def timed(spark: SparkSession, run: Callable[[], DataFrame]) -> dict:
    """Wall seconds, machine seconds and bytes read of writing ``run()`` to nowhere."""
    return metered(spark, lambda: run().write.format("noop").mode("overwrite").save())[1]


def startup_share(spark: SparkSession, run: Callable[[DataFrame], DataFrame], rows: DataFrame) -> dict:
    """The part of a query's wall time that is there without any rows: the same plan over none of them, over the whole."""
    ask = lambda df: min(timed(spark, lambda: run(df))["wall_s"] for _ in range(3))
    ask(rows)
    whole, none = ask(rows), ask(rows.filter(F.lit(False) | (F.col(rows.columns[0]).isNull() & F.col(rows.columns[0]).isNotNull())))
    return {"wall_s": whole, "startup_s": none, "startup_share": min(1.0, none / whole)}


def maintenance_ratio(maintained: DataFrame, rebuilt: DataFrame) -> DataFrame:
    return maintained.agg(F.count("*").alias("maintained")).crossJoin(rebuilt.agg(F.count("*").alias("rebuilt"))).withColumn("ratio", F.col("maintained") / F.col("rebuilt"))


def with_error(spec: SketchSpec, rel: float) -> SketchSpec:
    return replace(spec, target=ErrorTarget(rel=rel, delta=spec.target.delta))
