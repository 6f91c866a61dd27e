"""Rendezvous hashing of stable record keys over weighted shards.

Each (key, shard) pair gets an exponential race time ``-ln(u) / weight`` with ``u`` a
hash of both; the record goes to the shard that finishes first. The choice depends on the key and the
shard list alone, so one more shard takes records only into itself.

Defined cases: a null key is a key like any other; a null text has size 1 and
checksum 0; repeated rows share a shard and get slots of their own; an empty table gives
an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, text_of


def race_time(key: Column, shard: int, weight: float = 1.0) -> Column:
    """Exponential with rate ``weight``, from 53 bits of the hash of key and shard."""
    bits = F.shiftrightunsigned(F.xxhash64(F.lit("rendezvous"), key, F.lit(shard)), 11)
    return -F.log((bits + F.lit(0.5)) / F.lit(float(1 << 53))) / F.lit(float(weight))


def rendezvous_shard(key: Column, weights: Sequence[float]) -> Column:
    """The shard of ``key`` among ``len(weights)`` shards; a weight of 0 gets no records."""
    entries = [F.struct(race_time(key, k, w).alias("t"), F.lit(k).alias("shard")) for k, w in enumerate(weights) if w > 0]
    if not entries:
        raise ValueError("at least one shard needs a positive weight")
    return F.array_min(F.array(*entries))["shard"]


def assign_shards(df: DataFrame, key: str = "doc_id", text: str = "text", weights: Sequence[float] = (1.0,) * 8, added_weight: float = 1.0) -> DataFrame:
    """key, size, text_crc32, shard and the shard with one more of ``added_weight``. No shuffle."""
    body = text_of(text)
    return df.select(
        F.col(key),
        (F.octet_length(body) + 1).cast("long").alias("size"),
        F.crc32(body.cast("binary")).alias("text_crc32"),
        rendezvous_shard(F.col(key), weights).cast("int").alias("shard"),
        rendezvous_shard(F.col(key), [*weights, added_weight]).cast("int").alias("grown_shard"),
    )


def number_slots(assigned: DataFrame, shard: str = "shard") -> DataFrame:
    """Add ``slot``, gapless from 0 within each shard.

    Rows are numbered within (shard, input partition), whose size the reader bounds, and shifted
    by the counts of the partitions before; no shard meets in one task. The narrow rows are
    written once, so both passes see the same partitions.
    """
    part, order = "__slot_part", "__slot_order"
    fixed = cut(assigned.withColumn(part, F.spark_partition_id()).withColumn(order, F.monotonically_increasing_id()))
    before = W.partitionBy(shard).orderBy(part).rowsBetween(W.unboundedPreceding, -1)
    starts = fixed.groupBy(shard, part).agg(F.count("*").alias("__n")).select(shard, part, F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start"))
    inside = W.partitionBy(shard, part).orderBy(order)
    numbered = fixed.withColumn("__rank", F.row_number().over(inside))
    return numbered.join(starts, [shard, part]).withColumn("slot", (F.col("__start") + F.col("__rank") - 1).cast("long")).drop(part, order, "__rank", "__start")
