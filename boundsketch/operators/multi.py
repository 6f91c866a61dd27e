"""Several aggregates in one query: a sketch for each, or one sketch that any scheme's vote fills."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import estimate, sketch
from .sketch import Sketch
from ..spec import SketchSpec


def decomposed(df: DataFrame, spec: SketchSpec, values: Sequence[str]) -> DataFrame:
    """One sketch per value column; the sub-answers meet on the keys (groups, not rows, are joined)."""
    parts = []
    for v in values:
        a = estimate.answers(sketch.build(df, replace(spec, value=v)))
        parts.append(a.select(*spec.keys, *(F.col(c).alias(f"{v}_{c}") for c in ("avg", "avg_err", "sum", "sum_err", "rows_used"))))
    return reduce(lambda a, b: a.join(b, list(spec.keys)), parts)


def union_sketch(df: DataFrame, spec: SketchSpec, values: Sequence[str], shared_rank: bool = True) -> tuple[DataFrame, dict[str, Sketch]]:
    """Rows that any scheme keeps, with a weight column w_<value> for each (null: not in that scheme).

    With a shared rank the schemes prefer the same rows, which keeps the union small.
    """
    ids = list(spec.row_id)
    parts: dict[str, Sketch] = {}
    flags = None
    for k, v in enumerate(values):
        parts[v] = sketch.build(df, replace(spec, value=v, seed=spec.seed if shared_rank else spec.seed + k))
        kept = parts[v].rows.select(*ids, *(F.when(F.lit(o == v), F.col("row_weight")).alias(f"w_{o}") for o in values))
        flags = kept if flags is None else flags.unionByName(kept)
    weights = flags.groupBy(*ids).agg(*(F.max(f"w_{v}").alias(f"w_{v}") for v in values))
    return df.join(weights, ids), parts


def union_answers(rows: DataFrame, keys: Sequence[str], values: Sequence[str]) -> DataFrame:
    """avg and sum per value column from a union sketch."""
    out = []
    for v in values:
        w = F.col(f"w_{v}")
        x = F.col(v).cast("double")
        out += [(F.sum(x * w) / F.sum(w)).alias(f"{v}_avg"), F.sum(x * w).alias(f"{v}_sum")]
    return rows.groupBy(*keys).agg(*out, F.count("*").alias("rows_used"))
