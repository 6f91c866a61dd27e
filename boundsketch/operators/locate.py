"""Bucket lookup: each row's bucket, or null for a value in no bucket (an outlier)."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bucket tables beyond so many bytes are joined instead of broadcast.
BROADCAST_BYTES = 64 << 20
CELLS = 64


def assign(df: DataFrame, scheme: DataFrame, keys: Sequence[str], x: str, strategy: str = "binned_join") -> DataFrame:
    """``df`` plus bucket_id. Buckets are closed intervals of observed values; gaps between them are outside."""
    return {"binned_join": binned_join, "broadcast_search": broadcast_search, "asof_window": asof_window, "range_join": range_join}[strategy](df, scheme, list(keys), x)


def cells_of(scheme: DataFrame, keys: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """(cell width per group, buckets by cell). The width is the median bucket's, but at least the widest's part in CELLS."""
    widths = scheme.groupBy(*keys).agg(F.greatest(F.percentile_approx(F.col("hi") - F.col("lo"), 0.5), F.max(F.col("hi") - F.col("lo")) / CELLS).alias("w"))
    widths = widths.withColumn("w", F.when(F.col("w") > 0, F.col("w")).otherwise(1.0))
    at = lambda c: F.floor(F.col(c) / F.col("w"))
    cells = scheme.join(widths, keys).select(*keys, "bucket_id", F.col("lo").alias("__lo"), F.col("hi").alias("__hi"), F.explode(F.sequence(at("lo"), at("hi"))).alias("__cell"))
    return widths.select(*keys, F.col("w").alias("__w")), cells


def binned_join(df: DataFrame, scheme: DataFrame, keys: list[str], x: str) -> DataFrame:
    """An equi-join on (keys, cell) with a range test; small schemes are broadcast by the engine's own size limit, so rows stay in place."""
    widths, cells = cells_of(scheme, keys)
    v = F.col(x).cast("double")
    placed = df.join(widths, keys, "left").withColumn("__cell", F.floor(v / F.col("__w")))
    cells = cells.withColumnsRenamed({k: f"__k_{k}" for k in keys} | {"__cell": "__at"})
    on = [F.col(k) == F.col(f"__k_{k}") for k in keys] + [F.col("__cell") == F.col("__at"), v >= F.col("__lo"), v <= F.col("__hi")]
    return placed.join(cells, on, "left").select(*df.columns, "bucket_id")


def broadcast_search(df: DataFrame, scheme: DataFrame, keys: list[str], x: str) -> DataFrame:
    """Bisection in sorted bucket arrays on the workers; beyond BROADCAST_BYTES, the join instead."""
    each = F.lit(24) + sum((F.coalesce(F.octet_length(F.col(k).cast("string")), F.lit(0)) for k in keys), F.lit(64 * len(keys)))
    if (scheme.agg(F.sum(each)).first()[0] or 0) > BROADCAST_BYTES:
        return binned_join(df, scheme, keys, x)
    table: dict[tuple, list] = {}
    for r in scheme.select(*keys, "lo", "hi", "bucket_id").orderBy(*keys, "lo").collect():
        table.setdefault(tuple(r[k] for k in keys), []).append((r["lo"], r["hi"], r["bucket_id"]))
    arrays = {k: tuple(np.array(c) for c in zip(*v, strict=True)) for k, v in table.items()}
    shared = df.sparkSession.sparkContext.broadcast(arrays)
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = dict(zip(batch.schema.names, batch.columns, strict=True))
            v = column["__x"].to_numpy(zero_copy_only=False).astype(float)
            groups: dict[tuple, list[int]] = {}
            for i, k in enumerate(zip(*(column[k].to_pylist() for k in keys), strict=True)):
                groups.setdefault(k, []).append(i)
            out = np.full(batch.num_rows, -1, np.int64)
            for k, rows in groups.items():
                if k in shared.value:
                    lo, hi, ids = shared.value[k]
                    at = np.searchsorted(lo, v[rows], side="right") - 1
                    inside = (at >= 0) & (v[rows] <= hi[np.maximum(at, 0)])
                    out[rows] = np.where(inside, ids[np.maximum(at, 0)], -1)
            yield pa.RecordBatch.from_arrays([*(column[c] for c in names), pa.array(out, pa.int32(), mask=out < 0)], names=[*names, "bucket_id"])

    return df.withColumn("__x", F.col(x).cast("double")).mapInArrow(run, T.StructType([*df.schema.fields, T.StructField("bucket_id", T.IntegerType())]))


def asof_window(df: DataFrame, scheme: DataFrame, keys: list[str], x: str) -> DataFrame:
    """The last bucket that starts at or before the value, by a window over rows and starts. Sorts each group in one task: for small groups."""
    rows = df.withColumn("__at", F.col(x).cast("double")).withColumn("__kind", F.lit(1)).withColumn("__b", F.lit(None).cast("struct<id:int,hi:double>"))
    starts = scheme.select(*keys, F.col("lo").alias("__at"), F.lit(0).alias("__kind"), F.struct(F.col("bucket_id").alias("id"), F.col("hi").alias("hi")).alias("__b"))
    both = rows.unionByName(starts, allowMissingColumns=True)
    held = both.withColumn("__b", F.last("__b", ignorenulls=True).over(W.partitionBy(*keys).orderBy(F.col("__at").asc_nulls_first(), "__kind"))).filter("__kind = 1")
    return held.select(*df.columns, F.when(F.col("__at") <= F.col("__b.hi"), F.col("__b.id")).alias("bucket_id"))


def range_join(df: DataFrame, scheme: DataFrame, keys: list[str], x: str) -> DataFrame:
    """The plain inequality join; meets every row with every bucket of its group. For small schemes."""
    b = scheme.select(*(F.col(k).alias(f"__k_{k}") for k in keys), F.col("lo").alias("__lo"), F.col("hi").alias("__hi"), "bucket_id")
    v = F.col(x).cast("double")
    on = [F.col(k) == F.col(f"__k_{k}") for k in keys] + [v >= F.col("__lo"), v <= F.col("__hi")]
    return df.join(b, on, "left").select(*df.columns, "bucket_id")
