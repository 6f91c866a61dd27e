"""Keeping a sketch good as data comes and goes: audit, landmark inserts, sliding steps, planning, rebuilding.

Buckets stay fixed; only counters and sampled rows change. Every choice among rows is by permanent random rank, so a step gives the
same result however often it is retried.

A sliding window keeps, beside its sketch, how many rows each bucket took in each slice of time, counted as they came. A step reads
the sketch, these counters and the new slice; raw rows of the window are read again only for the groups that must be rebuilt.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass, replace
from itertools import product as cartesian

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hoeffding import bound, log_term
from ..functions.ranks import rank_key
from ..spec import SketchSpec
from ..storage import cut
from . import locate, profile, sketch
from .sketch import Sketch


def own_bound(lo, hi, kept, population, delta: float) -> Column:
    """0 for a bucket kept whole, infinite for one with rows and no sample."""
    kept, population = (F.col(c) if isinstance(c, str) else c for c in (kept, population))
    return F.when(population <= kept, 0.0).when(kept <= 0, F.lit(float("inf"))).otherwise(bound(lo, hi, kept, delta))


def audit(state: DataFrame, keys: Sequence[str], eps: str, delta: float) -> DataFrame:
    """keys, rows, kept, linear_bound, target, ok. ``state`` has lo, hi, population, kept and the group's ``eps``."""
    s = state.withColumn("__own", own_bound("lo", "hi", "kept", "population", delta)).filter("population > 0")
    g = s.groupBy(*keys).agg(F.sum("population").alias("rows"), F.sum("kept").alias("kept"), (F.sum(F.col("population") * F.col("__own")) / F.sum("population")).alias("linear_bound"), F.first(eps).alias("target"))
    return g.withColumn("ok", F.col("linear_bound") <= F.col("target") * (1 + 1e-12))


def append(s: Sketch, old: DataFrame, delta_rows: DataFrame) -> Sketch:
    """Landmark insert. The old sample and the new rows compete by rank for the buckets' capacities.

    Equal to applying the scheme to old and new data together, but reads only the sketch and the new rows;
    ``old`` is used for nothing but the columns. A stored capacity is the size for an unlimited population, so bounds never grow.
    """
    keys, spec = list(s.spec.keys), s.spec
    fresh = locate.assign(delta_rows.filter(F.col(spec.value).isNotNull()), s.scheme.filter("bucket_id > 0"), keys, spec.value).withColumn("bucket_id", F.coalesce("bucket_id", F.lit(0)))
    counts = fresh.groupBy(*keys, "bucket_id").agg(F.count("*").alias("added"), F.min(F.col(spec.value).cast("double")).alias("__lo"), F.max(F.col(spec.value).cast("double")).alias("__hi"))
    merged = s.scheme.join(counts, [*keys, "bucket_id"], "full")
    out = F.col("bucket_id") == 0
    merged = merged.withColumn("population", F.coalesce("population", F.lit(0)) + F.coalesce("added", F.lit(0)))
    merged = merged.withColumn("lo", F.when(out, F.least("lo", "__lo")).otherwise(F.col("lo"))).withColumn("hi", F.when(out, F.greatest("hi", "__hi")).otherwise(F.col("hi")))
    merged = merged.withColumn("eps", F.when(out, 0.0).otherwise(F.col("eps"))).withColumn("origin", F.when(out, "outlier").otherwise(F.col("origin"))).drop("__lo", "__hi", "added")
    merged = merged.withColumn("n_target", F.coalesce(F.least("capacity", "population"), F.col("population")))
    columns = old.columns
    held = s.rows.select(*columns, "bucket_id").unionByName(fresh.select(*columns, "bucket_id"))
    merged = cut(merged)
    groups = None if s.groups is None else cut(profile.merge(s.groups.unionByName(profile.groups(delta_rows, keys, spec.value)), keys))
    # Ranks of the old sample are the smallest of all old rows, so the merged sample needs no threshold on them.
    return Sketch(_lowest(held, merged, spec), merged, spec, groups)


def _lowest(held: DataFrame, scheme: DataFrame, spec: SketchSpec) -> DataFrame:
    return sketch.reservoir(held, scheme, list(spec.keys), spec.row_id, spec.rank_fn, spec.seed)


@dataclass(frozen=True)
class PlanBucket:
    """One bucket after expiry: width, own target, live rows, rows kept, rows that may be added, identity."""

    bucket: int
    width: float
    eps: float
    live: int
    kept: int
    fresh: int


def _load(b: PlanBucket, add: int, k: float) -> float:
    n = b.kept + add
    return 0.0 if n >= b.live else math.inf if n <= 0 else b.live * k * b.width / math.sqrt(n)


def plan_group(buckets: Sequence[PlanBucket], eps: float, delta: float, method: str = "population") -> list[int] | None:
    """Rows to add to each bucket so that the linear bound holds; None means rebuild.

    ``population``: largest buckets first, each raised to its own size, then to all it has, stopping at the first
    sufficient number, with a give-back pass. ``marginal``: one row at a time where the bound falls most.
    ``enumerate``: the optimum, for a few small buckets.
    """
    k = math.sqrt(log_term(delta) / 2)
    budget = eps * sum(b.live for b in buckets)
    add = [0] * len(buckets)
    for i, b in enumerate(buckets):
        if b.live and (b.eps <= 0):
            add[i] = b.fresh
        elif b.live and not b.kept:
            add[i] = 1
        if add[i] > b.fresh:
            return None
    loads = [_load(b, a, k) for b, a in zip(buckets, add, strict=True)]
    tolerance = budget * 1e-12
    if method == "enumerate":
        best = None
        for choice in cartesian(*(range(a, b.fresh + 1) for a, b in zip(add, buckets, strict=True))):
            if sum(_load(b, a, k) for b, a in zip(buckets, choice, strict=True)) <= budget + tolerance and (best is None or sum(choice) < sum(best)):
                best = list(choice)
        return best
    if method == "marginal":
        while sum(loads) > budget + tolerance:
            gains = [(loads[i] - _load(b, add[i] + 1, k), -i) for i, b in enumerate(buckets) if add[i] < b.fresh]
            if not gains:
                return None
            i = -max(gains)[1]
            add[i] += 1
            loads[i] = _load(buckets[i], add[i], k)
        return add
    order = sorted(range(len(buckets)), key=lambda i: (-buckets[i].live, buckets[i].bucket))
    for whole in (False, True):
        for i in order:
            if sum(loads) <= budget + tolerance:
                break
            b = buckets[i]
            own = b.live if b.eps <= 0 else min(b.live, max(1, math.ceil((k * b.width / b.eps) ** 2)))
            cap = b.fresh if whole else max(add[i], min(max(own - b.kept, 0), b.fresh))
            room = budget - (sum(loads) - loads[i])
            enough = math.ceil((b.live * k * b.width / room) ** 2) - b.kept if room > 0 else cap + 1
            add[i] = enough if add[i] < enough <= cap else max(add[i], cap)
            loads[i] = _load(b, add[i], k)
    if sum(loads) > budget + tolerance:
        return None
    for i in reversed(order):
        b = buckets[i]
        floor = b.fresh if b.eps <= 0 else 0 if b.kept else min(1, b.live)
        room = budget + tolerance - (sum(loads) - loads[i])
        while add[i] > floor and _load(b, add[i] - 1, k) <= room:
            add[i] -= 1
        loads[i] = _load(b, add[i], k)
    return add


def relaxed_bound(buckets: Sequence[PlanBucket], eps: float, delta: float) -> float:
    """A lower limit of the total sample when no bucket is kept whole: sizes may be real and free."""
    k = math.sqrt(log_term(delta) / 2)
    live = sum(b.live for b in buckets)
    return sum((b.live * k * b.width) ** (2 / 3) for b in buckets) ** 3 / (eps * live) ** 2 if live else 0.0


def plan(state: DataFrame, keys: Sequence[str], delta: float, method: str = "population") -> DataFrame:
    """state plus n_add and rebuild. One group's buckets (not rows) meet in a task."""
    schema = T.StructType([*(f for f in state.schema.fields), T.StructField("n_add", T.LongType()), T.StructField("rebuild", T.BooleanType())])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("bucket_id").reset_index(drop=True)
        buckets = [PlanBucket(int(r.bucket_id), float(r.hi - r.lo), float(r.eps), int(r.live), int(r.survived), int(r.added)) for r in pdf.itertuples()]
        found = plan_group(buckets, float(pdf["target"].iloc[0]), delta, method)
        pdf["n_add"] = found if found is not None else [0] * len(pdf)
        pdf["rebuild"] = found is None
        return pdf

    return state.groupBy(*keys).applyInPandas(run, schema)


def slice_of(time: str, hours: int, origin: str = "1970-01-01") -> Column:
    """The start of the slice of ``hours``, counted from ``origin``, that a row belongs to."""
    offset = int(pd.Timestamp(origin).timestamp()) % (hours * 3600)
    return F.window(time, f"{hours} hours", startTime=f"{offset} seconds")["start"]


def place(rows: DataFrame, scheme: DataFrame, spec: SketchSpec) -> DataFrame:
    """Rows with a value and their bucket_id; 0 for outliers."""
    held = locate.assign(rows.filter(F.col(spec.value).isNotNull()), scheme.filter("bucket_id > 0"), list(spec.keys), spec.value)
    return held.withColumn("bucket_id", F.coalesce("bucket_id", F.lit(0)))


def count_slices(placed: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    """keys, bucket_id, slice, rows, lo, hi: the counters that a window keeps."""
    v = F.col(value).cast("double")
    return placed.groupBy(*keys, "bucket_id", "slice").agg(F.count("*").alias("rows"), F.min(v).alias("lo"), F.max(v).alias("hi"))


def total_slices(rows: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    """keys, slice, rows, n, total: what a group's mean and counts follow from."""
    return rows.groupBy(*keys, "slice").agg(F.count("*").alias("rows"), F.count(value).alias("n"), F.sum(F.col(value).cast("double")).alias("total"))


def slide_counters(s: Sketch, counters: DataFrame, fresh: DataFrame, time: str, start: str) -> DataFrame:
    """Per bucket: rows and sample rows that expire before ``start``, rows added, rows live, sample rows that survive.

    ``counters`` are the window's by slice, ``fresh`` those of the new slices.
    """
    on = [*s.spec.keys, "bucket_id"]
    edge = F.lit(start).cast("timestamp_ntz")
    gone = F.col("slice") < edge
    total = counters.groupBy(*on).agg(F.sum("rows").alias("population_before"), F.sum(F.when(gone, F.col("rows")).otherwise(0)).alias("deleted"))
    kept = s.rows.groupBy(*on).agg(F.count("*").alias("kept_before"), F.count_if(F.col(time) < edge).alias("kept_deleted"))
    new = fresh.groupBy(*on).agg(F.sum("rows").alias("added"))
    j = total.join(kept, on, "full").join(new, on, "full")
    for c in ("population_before", "deleted", "kept_before", "kept_deleted", "added"):
        j = j.withColumn(c, F.coalesce(c, F.lit(0).cast("long")))
    return j.withColumn("live", F.col("population_before") - F.col("deleted") + F.col("added")).withColumn("survived", F.col("kept_before") - F.col("kept_deleted"))


@dataclass
class Window:
    """A sliding window: its sketch, its counters by bucket and slice, its totals by group and slice."""

    sketch: Sketch
    counters: DataFrame
    totals: DataFrame
    time: str
    hours: int
    origin: str = "1970-01-01"

    @property
    def groups(self) -> DataFrame:
        keys = list(self.sketch.spec.keys)
        g = self.totals.groupBy(*keys).agg(F.sum("rows").alias("rows"), F.sum("n").alias("n"), F.sum("total").alias("total"))
        return g.withColumn("mean", F.try_divide("total", "n"))


@dataclass
class Slide:
    window: Window
    state: DataFrame
    #: The groups that were rebuilt; empty if none.
    failed: DataFrame
    rebuilt: bool

    @property
    def sketch(self) -> Sketch:
        return self.window.sketch


def open_window(df: DataFrame, spec: SketchSpec, time: str, hours: int, built: Sketch | None = None, origin: str = "1970-01-01") -> Window:
    """The first window: a sketch of ``df``, and counters by slices of ``hours`` from ``origin``; windows must begin with a slice."""
    rows = df.withColumn("slice", slice_of(time, hours, origin))
    s = built or sketch.build(df, spec)
    s = Sketch(s.rows.drop("slice"), s.scheme, spec, s.groups)
    counters = cut(count_slices(place(rows, s.scheme, spec), spec.keys, spec.value))
    return Window(s, counters, cut(total_slices(rows, spec.keys, spec.value)), time, hours, origin)


def advance(w: Window, fresh_rows: DataFrame, start: str, live_rows: DataFrame | None = None, allocation: str = "free", method: str = "population") -> Slide:
    """One step: drop what lies before ``start``, add a planned number of the new rows, audit, rebuild the groups that fail.

    ``allocation="free"`` adds as many new rows per bucket as the plan says and weighs old and new together;
    ``"slice"`` weighs what survives and what comes separately; ``"threshold"`` takes the new rows whose ranks lie below
    the largest kept rank, which leaves a truly uniform sample, and only audits. ``live_rows``, the raw rows of the new window,
    are read for failing groups only.
    """
    s, spec = w.sketch, w.sketch.spec
    keys, delta = list(spec.keys), spec.target.delta
    on, columns = [*keys, "bucket_id"], fresh_rows.columns
    if (pd.Timestamp(start) - pd.Timestamp(w.origin)).total_seconds() % (w.hours * 3600):
        raise ValueError("a window must begin with a slice")
    edge = F.lit(start).cast("timestamp_ntz")
    sliced = fresh_rows.withColumn("slice", slice_of(w.time, w.hours, w.origin))
    fresh = cut(place(sliced, s.scheme, spec).withColumn("rank_key", rank_key(spec.row_id, spec.seed, spec.rank_fn)))
    new_counts = count_slices(fresh, keys, spec.value)
    totals = cut(w.totals.filter(F.col("slice") >= edge).unionByName(total_slices(sliced, keys, spec.value)))
    counts = slide_counters(s, w.counters, new_counts, w.time, start)
    bounds = s.scheme.select(*on, "lo", "hi", "eps", "capacity", "origin", "scheme_id")
    ends = new_counts.filter("bucket_id = 0").groupBy(*on).agg(F.min("lo").alias("__lo"), F.max("hi").alias("__hi"))
    state = counts.join(bounds, on, "left").join(ends, on, "left").withColumn("lo", F.coalesce(F.least("lo", "__lo"), "lo", "__lo")).withColumn("hi", F.coalesce(F.greatest("hi", "__hi"), "hi", "__hi")).withColumn("eps", F.coalesce("eps", F.lit(0.0))).drop("__lo", "__hi").filter("live > 0")
    means = totals.groupBy(*keys).agg((F.sum("total") / F.sum("n")).alias("__mean"))
    state = state.join(means.withColumn("target", spec.target.column(F.col("__mean"))).drop("__mean"), keys)
    survivors = s.rows.filter(F.col(w.time) >= edge).select(*columns, "bucket_id", "rank_key")
    if allocation == "threshold":
        limit = survivors.groupBy(*on).agg(F.max("rank_key").alias("__limit"))
        whole = state.filter("survived = population_before - deleted").select(*on, F.lit(True).alias("__whole"))
        taken = fresh.join(limit, on, "left").join(whole, on, "left").filter(F.col("__whole") | (F.col("rank_key") <= F.col("__limit"))).select(*columns, "bucket_id", "rank_key")
        planned = state.join(taken.groupBy(*on).agg(F.count("*").alias("n_add")), on, "left").withColumn("n_add", F.coalesce("n_add", F.lit(0)))
        checked = audit(planned.withColumn("kept", F.col("survived") + F.col("n_add")).withColumn("population", F.col("live")), keys, "target", delta)
        planned = cut(planned.join(checked.select(*keys, (~F.col("ok")).alias("rebuild")), keys))
    else:
        planned = cut(plan(state, keys, delta, method))
        fitted = planned.withColumn("population", F.col("added")).filter("n_add > 0").select(*on, "population", "n_add")
        taken = sketch.reservoir(fresh.drop("rank_key"), fitted, keys, spec.row_id, spec.rank_fn, spec.seed, limit="n_add").select(*columns, "bucket_id", "rank_key")
    failed = planned.filter("rebuild").select(*keys).distinct()
    fine = planned.filter("NOT rebuild")
    populations = fine.withColumn("population", F.col("live"))
    scheme = populations.withColumn("n_target", F.col("survived") + F.col("n_add")).select(*on, "lo", "hi", "eps", "population", "n_target", "capacity", F.coalesce("origin", F.lit("outlier")).alias("origin"), F.coalesce("scheme_id", F.lit("s")).alias("scheme_id"))
    if allocation == "slice":
        # A part without sample rows is stood for by the other.
        lasting = F.col("population_before") - F.col("deleted")
        of_old = F.when((F.col("n_add") > 0) | (F.col("added") == 0), lasting).otherwise(F.col("live"))
        of_new = F.when((F.col("survived") > 0) | (lasting == 0), F.col("added")).otherwise(F.col("live"))
        old = sketch.weigh(survivors, populations.withColumn("population", of_old), keys)
        rows = old.unionByName(sketch.weigh(taken, populations.withColumn("population", of_new), keys))
    else:
        rows = sketch.weigh(survivors.unionByName(taken), populations, keys)
    counters = w.counters.filter(F.col("slice") >= edge).unionByName(new_counts)
    rebuilt = not failed.isEmpty()
    if rebuilt:
        if live_rows is None:
            raise ValueError("a group must be rebuilt, which needs the raw rows of the window")
        again = open_window(live_rows.join(failed, keys, "left_semi"), spec, w.time, w.hours, origin=w.origin)
        counters = counters.join(failed, keys, "left_anti").unionByName(again.counters)
        scheme = scheme.unionByName(again.sketch.scheme)
        rows = rows.unionByName(again.sketch.rows.select(*rows.columns))
    moved = Window(Sketch(cut(rows), cut(scheme) if rebuilt else scheme, spec), cut(counters), totals, w.time, w.hours, w.origin)
    moved.sketch.groups = moved.groups
    return Slide(moved, planned, failed, rebuilt)


def slide(s: Sketch, window_rows: DataFrame, fresh_rows: DataFrame, time: str, start: str, allocation: str = "free", method: str = "population", hours: int = 1) -> Slide:
    """One step from a sketch without counters: they are counted here, once, from the rows of the old window."""
    w = open_window(window_rows, s.spec, time, hours, s)
    live = window_rows.filter(F.col(time) >= F.lit(start).cast("timestamp_ntz")).unionByName(fresh_rows)
    return advance(w, fresh_rows, start, live, allocation, method)


def refreshed(s: Sketch, df: DataFrame, last_built: str, now: str, every_days: int) -> tuple[Sketch, bool]:
    """The sketch, rebuilt from ``df`` if the periodic refresh is due."""
    return (rebuild(df, s.spec), True) if due(last_built, now, every_days) else (s, False)


def rebuild(df: DataFrame, spec: SketchSpec) -> Sketch:
    return sketch.build(df, spec)


def due(last_built: str, now: str, every_days: int) -> bool:
    """Whether the periodic refresh is due."""
    return (pd.Timestamp(now) - pd.Timestamp(last_built)).days >= every_days


def with_relative_target(spec: SketchSpec, rel: float) -> SketchSpec:
    return replace(spec, target=replace(spec.target, rel=rel, abs=None))
