"""Reservoirs, weights and the two-scan sketch build."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.ranks import rank_key, share_of, unit
from ..spec import SketchSpec
from ..storage import cut
from . import locate, profile
from . import scheme as schemes

#: Standard deviations and rows by which the rank threshold of a bucket lies above its limit.
DEVIATIONS, SPARE = 8, 20
#: Rows of a bucket that meet in one task, on average.
PART_ROWS = 1 << 20


@dataclass
class Sketch:
    """Sample rows (source columns, bucket_id, rank_key, row_weight), their scheme, the request, and the profile of all groups.

    Without a profile, counts of rows with null values are unknown and such queries are answered exactly.
    """

    rows: DataFrame
    scheme: DataFrame
    spec: SketchSpec
    groups: DataFrame | None = None


def reservoir(assigned: DataFrame, scheme: DataFrame, keys: Sequence[str], row_id: Sequence[str], rank_fn: str = "xxhash64", seed: int = 7, limit: str = "n_target") -> DataFrame:
    """The rows with the smallest ranks of each bucket, ``limit`` many (null: all), with rank_key and row_weight: a uniform sample without replacement.

    Equal to replacing reservoir rows while reading, but repeatable and mergeable. A rank is uniform, so of a bucket of N rows
    those below (limit + slack) / N hold the ``limit`` smallest; all others go before the shuffle, and a hot bucket sends little more than
    its limit. The slack fails in fewer than one bucket in 10^14, which then keeps what it has and is weighed so.
    Large buckets are dealt to parts of some ``PART_ROWS`` rows: those kept whole by hash, as they need no order; the others by
    stretches of rank, whose counts, from one more scan, say how many rows lie before each stretch.
    """
    on = [*keys, "bucket_id"]
    n, most = F.col("population"), F.col(limit)
    whole = most.isNull() | (most >= n)
    near = (most + DEVIATIONS * F.sqrt(most.cast("double")) + SPARE) / n
    parts = F.greatest(F.lit(1), F.ceil(F.when(whole, n).otherwise(most) / PART_ROWS)).cast("long")
    limits = scheme.select(*on, n.alias("__n"), most.alias("__limit"), whole.alias("__whole"), F.when(whole, 1.0).otherwise(near).alias("__near"), parts.alias("__parts"))
    ranked = assigned.filter(F.col("bucket_id").isNotNull()).withColumn("rank_key", rank_key(row_id, seed, rank_fn))
    share = share_of(F.col("rank_key"), rank_fn)
    stretch = F.least(F.floor(share / F.col("__near") * F.col("__parts")), F.col("__parts") - 1)
    low = ranked.join(limits, on).filter(F.col("__whole") | (share <= F.col("__near")))
    low = low.withColumn("__part", F.when(F.col("__whole"), F.pmod(F.xxhash64("rank_key"), F.col("__parts"))).otherwise(stretch))
    in_part = W.partitionBy(*on, "__part")
    placed = low.withColumn("__place", F.row_number().over(in_part.orderBy("rank_key", *row_id)))
    sent = F.count("*").over(in_part)
    spread = limits.filter("NOT __whole AND __parts > 1")
    if not spread.isEmpty():
        counts = low.filter("NOT __whole AND __parts > 1").groupBy(*on, "__part").agg(F.count("*").alias("__c"))
        of_bucket = W.partitionBy(*on)
        before = F.sum("__c").over(of_bucket.orderBy("__part")) - F.col("__c")
        placed = placed.join(counts.select(*on, "__part", before.alias("__before"), F.sum("__c").over(of_bucket).alias("__sent")), [*on, "__part"], "left")
        placed = placed.withColumn("__place", F.col("__place") + F.coalesce("__before", F.lit(0)))
        sent = F.coalesce("__sent", sent)
    weight = F.when(F.col("__whole"), F.lit(1.0)).otherwise(F.col("__n") / F.least("__limit", sent))
    kept = placed.withColumn("row_weight", weight).filter(F.col("__whole") | (F.col("__place") <= F.col("__limit")))
    return kept.drop("__n", "__limit", "__whole", "__near", "__parts", "__part", "__place", "__before", "__sent")


def weigh(sample: DataFrame, populations: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Set row_weight = rows of the bucket / sampled rows of the bucket."""
    on = [*keys, "bucket_id"]
    kept = sample.groupBy(*on).agg(F.count("*").alias("__n"))
    w = kept.join(populations.select(*on, "population"), on).select(*on, (F.col("population") / F.col("__n")).alias("row_weight"))
    return sample.drop("row_weight").join(w, on)


def bernoulli(df: DataFrame, row_id: Sequence[str], p: float | Column, seed: int = 7) -> DataFrame:
    """Each row independently with probability ``p``; a random size, no shuffle. Repeatable, since the coin is the row's rank."""
    return df.filter(unit(row_id, seed) < (p if isinstance(p, Column) else F.lit(float(p))))


def stratified_bernoulli(df: DataFrame, column: str, fractions: dict, row_id: Sequence[str], seed: int = 7) -> DataFrame:
    """Each row independently, with the probability of its stratum; strata without one give no rows."""
    p = F.lit(0.0)
    for value, share in fractions.items():
        p = F.when(F.col(column) == value, F.lit(float(share))).otherwise(p)
    return bernoulli(df, row_id, p, seed)


def apply(scheme: DataFrame, df: DataFrame, spec: SketchSpec, strategy: str = "binned_join") -> Sketch:
    """An existing scheme on (new) data: sizes follow from the stored bounds, outliers get a bucket that keeps all.

    Values in no bucket go to bucket 0 with bound 0 and weight 1.
    """
    keys = list(spec.keys)
    placed = locate.assign(df.filter(F.col(spec.value).isNotNull()), scheme, keys, spec.value, strategy).withColumn("bucket_id", F.coalesce("bucket_id", F.lit(0)))
    seen = placed.groupBy(*keys, "bucket_id").agg(F.count("*").alias("population"), F.min(F.col(spec.value).cast("double")).alias("__lo"), F.max(F.col(spec.value).cast("double")).alias("__hi"))
    old = scheme.drop("population", "n_target")
    now = seen.join(old, [*keys, "bucket_id"], "left")
    outlier = F.col("bucket_id") == 0
    now = now.withColumn("lo", F.when(outlier, F.col("__lo")).otherwise(F.col("lo"))).withColumn("hi", F.when(outlier, F.col("__hi")).otherwise(F.col("hi"))).withColumn("eps", F.when(outlier, 0.0).otherwise(F.col("eps"))).withColumn("origin", F.when(outlier, "outlier").otherwise(F.col("origin"))).drop("__lo", "__hi")
    now = now.withColumn("n_target", F.coalesce(F.least("capacity", "population"), F.col("population")))
    now = cut(now)
    return Sketch(reservoir(placed, now, keys, spec.row_id, spec.rank_fn, spec.seed), now, spec, cut(profile.groups(df, keys, spec.value)))


def build(df: DataFrame, spec: SketchSpec, strategy: str = "binned_join", scheme: DataFrame | None = None) -> Sketch:
    """Scan one designs the scheme, scan two assigns, samples and weighs."""
    source = df.filter(spec.predicate) if spec.predicate else df
    scheme, groups = schemes.design_with_groups(source, spec) if scheme is None else (scheme, None)
    placed = locate.assign(source.filter(F.col(spec.value).isNotNull()), scheme, spec.keys, spec.value, strategy)
    return Sketch(reservoir(placed, scheme, spec.keys, spec.row_id, spec.rank_fn, spec.seed), scheme, spec, groups)


def save(s: Sketch, folder: str) -> None:
    s.rows.write.mode("overwrite").parquet(f"{folder}/rows")
    s.scheme.write.mode("overwrite").parquet(f"{folder}/scheme")
    if s.groups is not None:
        s.groups.write.mode("overwrite").parquet(f"{folder}/groups")


def load(spark: SparkSession, folder: str, spec: SketchSpec, groups: bool = True) -> Sketch:
    read = spark.read.parquet
    return Sketch(read(f"{folder}/rows"), read(f"{folder}/scheme"), spec, read(f"{folder}/groups") if groups else None)
