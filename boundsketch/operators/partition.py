"""Partitioners: from values and error targets to buckets (keys, lo, hi, eps, population, n_target, origin).

``targets`` is a group profile with ``eps``, from ``profile.with_target``. Values are first collapsed to
(keys, value, multiplicity), so ties travel once and never split a bucket.

The linear scan runs alone in chunks of a group's range, ``chunk`` times the widest strict bucket each, counted from the
group's least value. Chunks depend on the profile only, so any plan and any number of partitions gives the same buckets, and a
chunk costs at most one bucket more than a scan without it.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hoeffding import log_term, size
from . import kernels

BUCKET = ["lo", "hi", "eps", "population", "n_target", "origin"]
#: Widest strict buckets in one chunk of a scan, and cells in one such bucket where values are rounded to cells.
CHUNK, CELLS = 1024, 32
#: Cells of the exact optimiser's tables that are held at once, over all groups met together.
TOGETHER = 2**19


def collapse(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame) -> DataFrame:
    """keys, x (double), mult, eps; one row per distinct value. Summed up before the shuffle."""
    counts = df.filter(F.col(x).isNotNull()).groupBy(*keys, F.col(x).cast("double").alias("x")).agg(F.count("*").alias("mult"))
    return counts.join(targets.select(*keys, F.col("eps").cast("double").alias("eps")), list(keys))


def _schema(df: DataFrame, keys: Sequence[str]) -> T.StructType:
    return T.StructType([df.schema[k] for k in keys] + [T.StructField("lo", T.DoubleType()), T.StructField("hi", T.DoubleType()), T.StructField("eps", T.DoubleType()), T.StructField("population", T.LongType()), T.StructField("n_target", T.LongType())])


def uniform(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, fpc: bool = False) -> DataFrame:
    """One bucket per group: the baseline that samples each group as a whole."""
    return targets.select(*keys, F.col("lo").cast("double").alias("lo"), F.col("hi").cast("double").alias("hi"), F.col("eps").cast("double").alias("eps"), F.col("n").alias("population"), size("lo", "hi", "n", "eps", delta, fpc).alias("n_target"), F.lit("init").alias("origin"))


def cell_of(x: Column, lo: Column, eps: Column, delta: float, widths: float) -> Column:
    """The number of the cell that holds ``x``, from the group's least value; cells are ``widths`` strict buckets wide."""
    return F.floor((x - lo) / (eps * (widths * math.sqrt(2 / log_term(delta)))))


def collapse_cells(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, cells: int) -> DataFrame:
    """keys, x and hi (least and largest value), mult, eps per cell of a ``cells``-th of a strict bucket.

    A map-side aggregation; its result grows with the range, not with the distinct values. Buckets keep true ends, so
    bounds stay exact; there are at most 1 + 1 / ``cells`` times as many.
    """
    t = targets.select(*keys, F.col("eps").cast("double").alias("eps"), F.col("lo").cast("double").alias("__lo"))
    v = df.filter(F.col(x).isNotNull()).select(*keys, F.col(x).cast("double").alias("__x")).join(t, list(keys))
    v = v.withColumn("__cell", cell_of(F.col("__x"), F.col("__lo"), F.col("eps"), delta, 1 / cells))
    return v.groupBy(*keys, "__cell").agg(F.min("__x").alias("x"), F.max("__x").alias("hi"), F.count("*").alias("mult"), F.first("eps").alias("eps")).drop("__cell")


def linear_scan(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, rule: str = "strict", impl: str = "arrow", chunk: int = CHUNK, cells: int = CELLS) -> DataFrame:
    """The linear scan. ``arrow``: exact, chunks in parallel; ``cells``: the same over rounded values, for groups of
    very many distinct values; ``gap`` and ``fold``: inside the JVM, one task a group, without chunks; ``recursive_sql``: a small-scale cross-check."""
    if impl == "cells":
        out = _scan_arrow(collapse_cells(df, keys, x, targets, delta, cells), keys, targets, delta, rule, chunk)
    elif impl == "arrow":
        out = _scan_arrow(collapse(df, keys, x, targets).withColumn("hi", F.col("x")), keys, targets, delta, rule, chunk)
    elif impl in ("fold", "gap") and rule == "strict":
        out = _scan_fold(collapse(df, keys, x, targets), keys, delta, gaps=impl == "gap")
    elif impl == "recursive_sql" and rule == "strict":
        out = _scan_recursive(collapse(df, keys, x, targets), keys, delta)
    else:
        raise ValueError(f"no {impl} form of the {rule} rule")
    return out.withColumn("origin", F.lit("init"))


def _scan_arrow(values: DataFrame, keys: Sequence[str], targets: DataFrame, delta: float, rule: str, chunk: int) -> DataFrame:
    """Each (group, chunk) is scanned alone, with the current bucket as the only state."""
    lows = targets.select(*keys, F.col("lo").cast("double").alias("__lo"))
    placed = values.join(lows, list(keys)).withColumn("__chunk", cell_of(F.col("x"), F.col("__lo"), F.col("eps"), delta, chunk))
    order = [*keys, "__chunk"]
    dealt = placed.repartition(*order).sortWithinPartitions(*order, "x").select(*order, "x", "hi", "mult", "eps")
    n = len(order)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state, group, types = None, None, None

        def emit(found: list, of: tuple) -> pa.RecordBatch:
            lo, hi, rows, take = zip(*found, strict=True)
            arrays = [pa.array([v] * len(found), t) for v, t in zip(of[:-1], types[:-1], strict=True)]
            return pa.RecordBatch.from_arrays([*arrays, pa.array(lo, pa.float64()), pa.array(hi, pa.float64()), pa.array([state.eps] * len(found), pa.float64()), pa.array(rows, pa.int64()), pa.array(take, pa.int64())], names=[*keys, "lo", "hi", "eps", "population", "n_target"])

        for batch in batches:
            if not batch.num_rows:
                continue
            types = [batch.column(k).type for k in range(n)]
            x, hi, mult, eps = (batch.column(n + k).to_numpy(zero_copy_only=False) for k in range(4))
            codes = [batch.column(k).dictionary_encode() for k in range(n)]
            ids = [c.indices.fill_null(-1).to_numpy(zero_copy_only=False) for c in codes]
            changed = np.zeros(batch.num_rows, bool)
            changed[0] = True
            for i in ids:
                changed[1:] |= i[1:] != i[:-1]
            starts = [*np.flatnonzero(changed).tolist(), batch.num_rows]
            for a, b in zip(starts, starts[1:], strict=False):
                here = tuple(batch.column(k)[a].as_py() for k in range(n))
                if state is None or here != group:
                    if state is not None and (rest := state.close()):
                        yield emit(rest, group)
                    state, group = kernels.Scan(eps[a], delta, rule), here
                if found := list(state.feed(x[a:b], mult[a:b], hi[a:b])):
                    yield emit(found, group)
        if state is not None and (rest := state.close()):
            yield emit(rest, group)

    return dealt.mapInArrow(run, _schema(values, keys))


def _scan_fold(values: DataFrame, keys: Sequence[str], delta: float, gaps: bool) -> DataFrame:
    """An array fold per group or, with ``gaps``, per stretch without a gap wider than a bucket may be; such gaps end buckets in any case."""
    log = log_term(delta)

    def reaches(width: Column, eps: Column) -> Column:
        return width * width * log <= 2 * eps * eps

    on = list(keys)
    if gaps:
        w = W.partitionBy(*keys).orderBy("x")
        jump = ~F.coalesce(reaches(F.col("x") - F.lag("x").over(w), F.col("eps")), F.lit(True))
        values = values.withColumn("stretch", F.sum(jump.cast("long")).over(w))
        on.append("stretch")
    rows = values.groupBy(*on).agg(F.first("eps").alias("eps"), F.array_sort(F.collect_list(F.struct("x", "mult"))).alias("v"))
    bucket = "struct<lo:double,hi:double,population:bigint>"
    start = F.struct(F.lit(None).cast(bucket).alias("open"), F.array().cast(f"array<{bucket}>").alias("done"))

    def step(a: Column, v: Column) -> Column:
        merged = F.struct(a["open"]["lo"].alias("lo"), v["x"].alias("hi"), (a["open"]["population"] + v["mult"]).alias("population"))
        fresh = F.struct(v["x"].alias("lo"), v["x"].alias("hi"), v["mult"].alias("population"))
        fits = reaches(v["x"] - a["open"]["lo"], F.col("eps"))
        opened = F.when(a["open"].isNull(), fresh).when(fits, merged).otherwise(fresh)
        done = F.when(a["open"].isNull() | fits, a["done"]).otherwise(F.array_append(a["done"], a["open"]))
        return F.struct(opened.cast(bucket).alias("open"), done.cast(f"array<{bucket}>").alias("done"))

    folded = rows.select(*keys, "eps", F.explode(F.aggregate("v", start, step, lambda a: F.array_append(a["done"], a["open"]))).alias("b"))
    return folded.select(*keys, "b.lo", "b.hi", "eps", "b.population", F.lit(1).cast("long").alias("n_target"))


def _scan_recursive(values: DataFrame, keys: Sequence[str], delta: float) -> DataFrame:
    """Next starts by a recursive query over a table of each value's next start; for small inputs only."""
    log = log_term(delta)
    v = values.withColumn("g", F.concat_ws("|", *(F.col(k).cast("string") for k in keys)))
    starts = values.sparkSession.sql(
        f"""
        WITH RECURSIVE nxt AS (
          SELECT a.g, a.x, min(b.x) AS nx FROM {{v}} a JOIN {{v}} b ON a.g = b.g AND b.x > a.x
          WHERE (b.x - a.x) * (b.x - a.x) * {log!r}D > 2 * a.eps * a.eps GROUP BY a.g, a.x),
        s(g, lo) AS (
          SELECT g, min(x) FROM {{v}} GROUP BY g
          UNION ALL
          SELECT s.g, nxt.nx FROM s JOIN nxt ON nxt.g = s.g AND nxt.x = s.lo)
        SELECT g, lo FROM s""",
        v=v,
    )
    marked = v.join(starts.select("g", F.col("lo").alias("x"), F.col("lo").alias("at")), ["g", "x"], "left")
    marked = marked.withColumn("at", F.last("at", ignorenulls=True).over(W.partitionBy("g").orderBy("x")))
    return marked.groupBy(*keys, "at").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), F.first("eps").alias("eps"), F.sum("mult").alias("population")).select(*keys, "lo", "hi", "eps", "population", F.lit(1).cast("long").alias("n_target"))


def _cells(values: DataFrame, keys: Sequence[str], targets: DataFrame, k: Column | int) -> DataFrame:
    ends = targets.select(*keys, F.col("lo").cast("double").alias("__lo"), F.col("hi").cast("double").alias("__hi"))
    k = k if isinstance(k, Column) else F.lit(k)
    cell = F.when(F.col("__hi") == F.col("__lo"), 0).otherwise(F.least(k - 1, F.floor((F.col("x") - F.col("__lo")) * k / (F.col("__hi") - F.col("__lo"))))).cast("int")
    return values.join(ends, list(keys)).withColumn("cell", cell)


def equal_width(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, k: int, width: str = "observed") -> DataFrame:
    """``k`` cells of equal width, each at the group's bound, sized by the cell's ``nominal`` or ``observed`` range."""
    cells = _cells(collapse(df, keys, x, targets), keys, targets, k)
    span = (F.col("__hi") - F.col("__lo")) / k
    out = cells.groupBy(*keys, "cell").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), F.first("eps").alias("eps"), F.sum("mult").alias("population"), F.first(span).alias("span"))
    take = size(F.lit(0.0), F.col("span"), "population", "eps", delta) if width == "nominal" else size("lo", "hi", "population", "eps", delta)
    return out.select(*keys, "lo", "hi", "eps", "population", take.alias("n_target"), F.lit("init").alias("origin"))


def most_cells(targets: DataFrame, keys: Sequence[str], delta: float) -> DataFrame:
    """keys, most: beyond so many cells of equal width each is as narrow as a strict bucket, and more of them save nothing."""
    strict = F.col("eps") * math.sqrt(2 / log_term(delta))
    return targets.select(*keys, (F.ceil((F.col("hi") - F.col("lo")).cast("double") / strict) + 1).cast("long").alias("most"))


def equal_width_sweep(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, kmax: int | None = None, width: str = "observed") -> DataFrame:
    """keys, k, n_total for k = 1 .. kmax, by default to each group's ``most_cells``. Each distinct value is met once per k."""
    last = F.lit(kmax).cast("long") if kmax else F.col("most")
    values = collapse(df, keys, x, targets).join(most_cells(targets, keys, delta), list(keys)).withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), last)))
    cells = _cells(values, keys, targets, F.col("k"))
    out = cells.groupBy(*keys, "k", "cell").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), F.first("eps").alias("eps"), F.sum("mult").alias("population"), F.first((F.col("__hi") - F.col("__lo")) / F.col("k")).alias("span"))
    take = size(F.lit(0.0), F.col("span"), "population", "eps", delta) if width == "nominal" else size("lo", "hi", "population", "eps", delta)
    return out.groupBy(*keys, "k").agg(F.sum(take).alias("n_total"))


def best_equal_width(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, kmax: int | None = None) -> DataFrame:
    """keys, k, n_total of the smallest total; ties go to the smaller k."""
    sweep = equal_width_sweep(df, keys, x, targets, delta, kmax)
    return sweep.groupBy(*keys).agg(F.min(F.struct("n_total", "k")).alias("b")).select(*keys, "b.k", "b.n_total")


def single_cut(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float) -> DataFrame:
    """Head and tail with the cheapest cut, or one bucket where no cut is cheaper; the tail may be kept whole."""
    values = collapse(df, keys, x, targets)
    up = W.partitionBy(*keys).orderBy("x")
    whole = W.partitionBy(*keys)
    v = values.withColumn("n_low", F.sum("mult").over(up)).withColumn("n_all", F.sum("mult").over(whole)).withColumn("first", F.min("x").over(whole)).withColumn("last", F.max("x").over(whole)).withColumn("next", F.lead("x").over(up))
    low = size("first", "x", "n_low", "eps", delta)
    high = F.when(F.col("next").isNull(), 0).otherwise(size("next", "last", F.col("n_all") - F.col("n_low"), "eps", delta))
    best = v.withColumn("n_first", low).withColumn("n_second", high).groupBy(*keys).agg(F.min(F.struct((F.col("n_first") + F.col("n_second")).alias("total"), F.col("next").isNotNull().alias("cut"), "x", "next", "first", "last", "n_low", "n_all", "eps", "n_first", "n_second")).alias("b"))
    head = F.struct(F.col("b.first").alias("lo"), F.col("b.x").alias("hi"), F.col("b.n_low").alias("population"), F.col("b.n_first").cast("long").alias("n_target"))
    tail = F.struct(F.col("b.next").alias("lo"), F.col("b.last").alias("hi"), (F.col("b.n_all") - F.col("b.n_low")).alias("population"), F.col("b.n_second").cast("long").alias("n_target"))
    two = best.select(*keys, F.col("b.eps").alias("eps"), F.explode(F.filter(F.array(head, tail), lambda s: s["population"] > 0)).alias("s"))
    return two.select(*keys, "s.lo", "s.hi", "eps", "s.population", "s.n_target", F.lit("init").alias("origin"))


def _at_most(values: DataFrame, keys: Sequence[str], most: int, unfold: bool) -> DataFrame:
    """The values, or an error if a group has more than ``most``, raised before any group is gathered."""
    counts = values.groupBy(*keys).agg((F.sum("mult") if unfold else F.count("*")).alias("__values"))
    problem = F.concat(F.lit("a group has "), F.col("__values").cast("string"), F.lit(f" values; the exact optimiser is limited to {most}"))
    fits = F.when(F.col("__values") > most, F.raise_error(problem).cast("boolean")).otherwise(F.lit(True))
    return values.join(counts, list(keys)).filter(fits).select(*values.columns)


def _dealt(values: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Groups over all cores: by their few bytes alone the engine would put many costly groups in one task."""
    return values.repartition(4 * values.sparkSession.sparkContext.defaultParallelism, *keys)


def _per_group(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, most: int | None, fn) -> DataFrame:
    """One call per group, refused beyond ``most`` distinct values, if given."""
    values = collapse(df, keys, x, targets)
    values = values if most is None else _at_most(values, keys, most, False)
    schema = _schema(values, keys)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("x")
        eps = float(pdf["eps"].iloc[0])
        rows = fn(pdf["x"].to_numpy(), pdf["mult"].to_numpy(), eps)
        out = pd.DataFrame(rows, columns=["lo", "hi", "population", "n_target", "eps"])
        for k in keys:
            out[k] = pdf[k].iloc[0]
        return out[[*keys, "lo", "hi", "eps", "population", "n_target"]]

    return _dealt(values, keys).groupBy(*keys).applyInPandas(run, schema).withColumn("origin", F.lit("init"))


def equal_bound_dp(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, max_n: int | None = None) -> DataFrame:
    """The optimum among schemes whose buckets all have the group's bound; a group's distinct values meet in a task, any number unless ``max_n`` is given."""
    return _per_group(df, keys, x, targets, max_n, lambda v, m, eps: [(*b, eps) for b in kernels.equal_bound_dp(v, m, eps, delta)])


def full_dp(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, max_n: int = 150) -> DataFrame:
    """The optimum with a bound of its own for each bucket; at most 500 rows per group, by default 150."""
    if max_n > 500:
        raise ValueError("the exact optimiser takes at most 500 rows per group")
    values = _at_most(collapse(df, keys, x, targets), keys, max_n, True)
    dealt = _dealt(values, keys).sortWithinPartitions(*keys, "x").select(*keys, "x", "mult", "eps")
    n = len(keys)

    def schemes(table: pa.Table, starts: np.ndarray) -> Iterator[pa.RecordBatch]:
        """The buckets of whole groups that begin at ``starts``; groups of one size are met together."""
        v, mult, eps = (table.column(n + k).to_numpy() for k in range(3))
        rows, v = np.add.reduceat(mult, starts), np.repeat(v, mult)
        first = np.cumsum(rows) - rows
        for size in np.unique(rows).tolist():
            of, step = np.flatnonzero(rows == size), max(1, TOGETHER // (size + 1) ** 2)
            for at in range(0, len(of), step):
                g = of[at : at + step]
                column, lo, hi, population, take, own = kernels.full_dp_schemes(v[first[g] + np.arange(size)[:, None]], eps[starts[g]], delta)
                ids = table.select(range(n)).take(pa.array(starts[g][column])).combine_chunks()
                found = [pa.array(lo), pa.array(hi), pa.array(own), pa.array(population, pa.int64()), pa.array(take, pa.int64())]
                yield from pa.Table.from_arrays([*ids.columns, *found], names=[*keys, "lo", "hi", "eps", "population", "n_target"]).to_batches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = None  # the rows of the group that may go on in the next batch
        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            table = (table if rest is None else pa.concat_tables([rest, table])).combine_chunks()
            changed = np.zeros(table.num_rows, bool)
            changed[0] = True
            for k in range(n):
                ids = table.column(k).combine_chunks().dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False)
                changed[1:] |= ids[1:] != ids[:-1]
            starts = np.flatnonzero(changed)
            rest = table.slice(starts[-1])
            if len(starts) > 1:
                yield from schemes(table.slice(0, starts[-1]), starts[:-1])
        if rest is not None:
            yield from schemes(rest, np.zeros(1, np.int64))

    return dealt.mapInArrow(run, _schema(values, keys)).withColumn("origin", F.lit("init"))


def full_dp_curve(df: DataFrame, keys: Sequence[str], x: str, targets: DataFrame, delta: float, max_n: int = 150) -> DataFrame:
    """keys, m, err: the least attainable error for each sample size."""
    values = _at_most(collapse(df, keys, x, targets), keys, max_n, True)
    schema = T.StructType([values.schema[k] for k in keys] + [T.StructField("m", T.LongType()), T.StructField("err", T.DoubleType())])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("x")
        v = np.repeat(pdf["x"].to_numpy(), pdf["mult"].to_numpy())
        error, _ = kernels.full_dp(v, delta)
        out = pd.DataFrame({"m": range(1, len(v) + 1), "err": error[len(v), 1:]})
        for k in keys:
            out[k] = pdf[k].iloc[0]
        return out[[*keys, "m", "err"]]

    return _dealt(values, keys).groupBy(*keys).applyInPandas(run, schema)
