"""Approximate queries: eligibility, rewriting onto a sketch, exact fallback."""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import estimate
from ..operators.sketch import Sketch
from ..spec import ErrorTarget

CERTIFIED = ("avg", "sum", "count")


@dataclass(frozen=True)
class ApproxQuery:
    """Aggregates (function, column) of one table by keys, under an optional predicate."""

    source: str
    keys: tuple[str, ...]
    aggregates: tuple[tuple[str, str], ...]
    predicate: str | None = None
    key_predicate: str | None = None
    target: ErrorTarget = ErrorTarget(rel=0.05)


@dataclass(frozen=True)
class SketchMeta:
    """What a registered sketch can answer."""

    scheme_id: str
    source: str
    keys: tuple[str, ...]
    value: str
    predicate: str | None
    target: ErrorTarget
    source_version: str = "1"
    build_seconds: float = 0.0
    bytes_scanned: int = 0


def _columns(predicate: str) -> set[str]:
    bare = re.sub(r"'[^']*'", "", predicate)
    return {w.lower() for w in re.findall(r"[A-Za-z_]\w*", bare)} - {"and", "or", "not", "in", "between", "like", "is", "null", "true", "false"}


def _same(a: str | None, b: str | None) -> bool:
    squeeze = lambda s: re.sub(r"\s+", " ", s or "").strip().lower()
    return squeeze(a) == squeeze(b)


def eligible(query: ApproxQuery, meta: SketchMeta) -> tuple[bool, str]:
    """Whether the sketch certifies the query, and why not."""
    if query.source != meta.source:
        return False, "another source"
    if not set(query.keys) <= set(meta.keys):
        return False, "finer grouping than the sketch"
    for fn, column in query.aggregates:
        if fn not in CERTIFIED:
            return False, f"{fn} has no bound"
        if column != meta.value and (fn, column) != ("count", "*"):
            return False, f"no sketch of {column}"
    if not _same(query.predicate, meta.predicate):
        return False, "another predicate"
    if query.key_predicate and not _columns(query.key_predicate) <= {k.lower() for k in meta.keys}:
        return False, "a predicate beyond the keys"
    if query.target.delta > meta.target.delta:
        return False, "a higher confidence than the sketch"
    if query.target.by or meta.target.by:
        return False, "targets by group are for experiments"
    mine, theirs = (query.target.rel, meta.target.rel) if query.target.rel is not None else (query.target.abs, meta.target.abs)
    if theirs is None or mine is None:
        return False, "another kind of error target"
    if mine < theirs:
        return False, "a smaller error than the sketch"
    return True, "ok"


def coarser(sketch: Sketch, keys: Sequence[str], key_predicate: str | None = None) -> DataFrame:
    """Answers by fewer keys: groups' bounds add up by population. all_rows and exact_mean come from the profile, which also
    has the groups without any value."""
    a = estimate.answers(sketch)
    p = sketch.groups.select(*sketch.spec.keys, F.col("rows").alias("__rows"), F.col("n").alias("__n"), F.col("total").cast("double").alias("__total"))
    if key_predicate:
        a, p = a.filter(key_predicate), p.filter(key_predicate)
    n = F.sum("rows_total")
    g = a.groupBy(*keys).agg(n.alias("rows_total"), F.sum("rows_used").alias("rows_used"), (F.sum("sum") / n).alias("avg"), (F.sum("sum_err") / n).alias("avg_err"))
    whole = p.groupBy(*keys).agg(F.sum("__rows").alias("all_rows"), F.sum("__n").alias("__n"), F.try_divide(F.sum("__total"), F.sum("__n")).alias("exact_mean"))
    same = [g[k].eqNullSafe(whole[k]) for k in keys]
    j = whole.join(g, same, "left").select(*(whole[k] for k in keys), "all_rows", "exact_mean", F.col("__n").alias("rows_total"), F.coalesce("rows_used", F.lit(0)).alias("rows_used"), "avg", F.coalesce("avg_err", F.lit(0.0)).alias("avg_err"))
    return j.withColumn("sum", F.col("avg") * F.col("rows_total")).withColumn("sum_err", F.col("avg_err") * F.col("rows_total")).withColumn("count", F.col("rows_total"))


def names(query: ApproxQuery) -> list[str]:
    """Column names of the aggregates: the function, with its column where a function occurs twice."""
    functions = [fn for fn, _ in query.aggregates]
    return [fn if functions.count(fn) == 1 else f"{fn}_{'all' if column == '*' else column}" for fn, column in query.aggregates]


def contract(answers: DataFrame, query: ApproxQuery, certified: bool) -> DataFrame:
    """keys, and for each aggregate its value, error and limits; rows_used, rows_total, certified."""
    out = []
    for (fn, column), name in zip(query.aggregates, names(query), strict=True):
        value = (F.col("all_rows") if certified and (fn, column) == ("count", "*") else F.col(fn if certified else name)).cast("double")
        err = F.lit(0.0) if fn == "count" or not certified else F.col(f"{fn}_err")
        out += [value.alias(name), err.alias(f"{name}_err"), (value - err).alias(f"{name}_lo"), (value + err).alias(f"{name}_hi")]
    return answers.select(*query.keys, *out, "rows_used", "rows_total", F.lit(certified).alias("certified"))


def exact_answers(df: DataFrame, query: ApproxQuery) -> DataFrame:
    for p in (query.predicate, query.key_predicate):
        df = df.filter(p) if p else df
    out = [{"avg": F.avg, "sum": F.sum, "count": F.count, "min": F.min, "max": F.max}[fn](column).cast("double").alias(name) for (fn, column), name in zip(query.aggregates, names(query), strict=True)]
    n = F.count("*")
    return df.groupBy(*query.keys).agg(*out, n.alias("rows_used"), n.alias("rows_total"))


def within(query: ApproxQuery) -> Column:
    """Whether an answer's bound meets the query's own target; counts are exact."""
    if all(fn == "count" for fn, _ in query.aggregates):
        return F.lit(True)
    target = F.lit(float(query.target.abs)) if query.target.abs is not None else F.lit(float(query.target.rel)) * F.abs("exact_mean")
    return F.coalesce(F.col("avg_err") <= target * (1 + 1e-9), F.col("avg_err") == 0)


def answer(query: ApproxQuery, df: DataFrame, candidates: Sequence[tuple[SketchMeta, Sketch]]) -> DataFrame:
    """From the first sketch that certifies the query; groups whose bound misses the target, and all others, exactly."""
    for meta, sketch in candidates:
        if eligible(query, meta)[0] and sketch.groups is not None:
            found = coarser(sketch, query.keys, query.key_predicate).withColumn("__ok", within(query))
            missed = found.filter("NOT __ok").select(*(F.col(k).alias(f"__{k}") for k in query.keys))
            if missed.isEmpty():
                return contract(found, query, True)
            of_missed = df.join(missed, [F.col(k).eqNullSafe(F.col(f"__{k}")) for k in query.keys], "left_semi")
            return contract(found.filter("__ok"), query, True).unionByName(contract(exact_answers(of_missed, query), query, False))
    return contract(exact_answers(df, query), query, False)


_QUERY = re.compile(r"^\s*select\s+(?P<items>.+?)\s+from\s+(?P<source>\w+)(?:\s+where\s+(?P<where>.+?))?\s+group\s+by\s+(?P<keys>[\w,\s]+?)\s*$", re.I | re.S)
_AGGREGATE = re.compile(r"^(avg|sum|count|min|max)\s*\(\s*(\*|\w+)\s*\)(?:\s+as\s+\w+)?$", re.I)


def parse(spark: SparkSession, text: str, target: ErrorTarget) -> ApproxQuery | None:
    """A one-table group-by query; None for anything else. The engine's parser vets the text first."""
    spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
    m = _QUERY.match(text.strip().rstrip(";"))
    if not m:
        return None
    keys = tuple(k.strip() for k in m["keys"].split(","))
    aggregates = []
    for item in (i.strip() for i in m["items"].split(",")):
        a = _AGGREGATE.match(item)
        if a:
            aggregates.append((a[1].lower(), a[2]))
        elif item not in keys:
            return None
    where = m["where"]
    on_keys = where is not None and _columns(where) <= {k.lower() for k in keys}
    return ApproxQuery(m["source"], keys, tuple(aggregates), None if on_keys else where, where if on_keys else None, target)


def sql(spark: SparkSession, text: str, target: ErrorTarget, candidates: Sequence[tuple[SketchMeta, Sketch]]) -> DataFrame:
    """Answer SQL text over registered sketches; whatever is not understood runs as it is."""
    query = parse(spark, text, target)
    return spark.sql(text) if query is None else answer(query, spark.table(query.source), candidates)
