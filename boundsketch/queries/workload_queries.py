"""Workload queries: approximate answers of Q01-Q50, planned sizes of Q01-Q10, synthetic experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import estimate, measures, profile, sketch
from ..spec import ErrorTarget, SketchSpec
from ..storage import cut
from ..workloads import ALL, PRODUCTION, Workload
from . import oracle

FIVE = ErrorTarget(rel=0.05)


def spec_of(w: Workload, rule: str = "strict", target: ErrorTarget = FIVE) -> SketchSpec:
    return SketchSpec(w.keys, "v", ("rid",), target, rule=rule, rank_fn="md5")


def rounded(a: DataFrame, keys) -> DataFrame:
    return a.select(*keys, *(F.round(c, 3).alias(c) for c in ("avg", "avg_err", "avg_joint")), "rows_used", "rows_total")


def answer_query(w: Workload):
    def run(spark, sf_dir):
        return rounded(estimate.answers(sketch.build(w.rows(spark, sf_dir), spec_of(w))), w.keys)

    return run


def answer_oracle(w: Workload) -> str:
    k = ", ".join(w.keys)
    return f"{oracle.strict_sql(w.sql, w.keys)}{oracle.answers_sql(w.keys)} SELECT {k}, round(avg, 3) AS avg, round(avg_err, 3) AS avg_err, round(avg_joint, 3) AS avg_joint, rows_used, rows_total FROM answers"


def size_query(w: Workload, rules=("uniform", "strict"), target: ErrorTarget = FIVE):
    def run(spark, sf_dir):
        sized = measures.sizes(w.rows(spark, sf_dir), w.keys, "v", target, rules)
        return measures.sampling_rate(sized, rules).select("rows", *rules, *(F.round(f"{r}_rate", 6).alias(f"{r}_rate") for r in rules))

    return run


def size_oracle(w: Workload, rel: float = 0.05) -> str:
    return f"""{oracle.strict_sql(w.sql, w.keys, rel)}
SELECT (SELECT sum(n) FROM prof)::BIGINT AS rows, u::BIGINT AS uniform, s::BIGINT AS strict, round(u / (SELECT sum(n) FROM prof), 6) AS uniform_rate, round(s / (SELECT sum(n) FROM prof), 6) AS strict_rate
FROM (SELECT sum({oracle.need_sql('(hi - lo)', 'n', 'eps')}) AS u FROM prof), (SELECT sum(take) AS s FROM buckets)"""


#: Columns of growing skew: near uniform, long tail, extreme tail. (table, value in whole numbers)
SKEWED = {
    "balance": ("customer", "CAST(round(c_acctbal * 100) AS BIGINT)", "c_custkey"),
    "value": ("events", "CAST(round(value * 100) AS BIGINT)", "event_id"),
    "square": ("events", "CAST(round(value * 100) AS BIGINT) * CAST(round(value * 100) AS BIGINT)", "event_id"),
}


def stretched(spark, sf_dir, column: str, value_range: int) -> DataFrame:
    """g, v (long, hundredths), rid: a column stretched to a fixed range and shifted to a mean of 500."""
    name, value, rid = SKEWED[column]
    c = spark.read.parquet(f"{sf_dir}/{name}.parquet").selectExpr(f"{value} AS c", f"CAST({rid} AS STRING) AS rid")
    ends = c.agg(F.min("c").alias("lo"), F.max("c").alias("hi"))
    part = (F.col("c") - F.col("lo")).cast("double") * (value_range * 100.0) / (F.col("hi") - F.col("lo")).cast("double")
    raw = cut(c.crossJoin(F.broadcast(ends)).select(F.round(part).cast("long").alias("raw"), "rid"))
    mean = raw.agg((50_000 - F.round(F.avg("raw"))).cast("long").alias("shift"))
    return raw.crossJoin(F.broadcast(mean)).select(F.lit("all").alias("g"), (F.col("raw") + F.col("shift")).alias("v"), "rid")


def stretched_sql(column: str, value_range: int) -> str:
    """The same rows for DuckDB."""
    name, value, rid = SKEWED[column]
    raw = f"SELECT CAST(round((c - min(c) OVER ())::DOUBLE * {value_range * 100}e0 / (max(c) OVER () - min(c) OVER ())::DOUBLE) AS BIGINT) AS raw, rid FROM (SELECT {value} AS c, CAST({rid} AS VARCHAR) AS rid FROM {name})"
    return f"SELECT 'all' AS g, raw + CAST(50000 - round(avg(raw) OVER ()) AS BIGINT) AS v, rid FROM ({raw})"


def skew_sizes(settings, rules=("uniform", "strict")):
    """Planned sizes over (column, range, error, confidence) settings."""

    def run(spark, sf_dir):
        out, held = None, {}
        for column, value_range, rel, delta in settings:
            if (column, value_range) not in held:
                held[column, value_range] = stretched(spark, sf_dir, column, value_range)
            s = measures.sizes(held[column, value_range], ["g"], "v", ErrorTarget(rel=rel, delta=delta), rules)
            s = s.select(F.lit(column).alias("column"), F.lit(value_range).alias("value_range"), F.lit(str(rel)).alias("rel"), F.lit(str(delta)).alias("delta"), "rows", *rules)
            out = s if out is None else out.unionByName(s)
        return out

    return run


def skew_oracle(settings, rule: str = "strict") -> str:
    parts = []
    for column, value_range, rel, delta in settings:
        made = (oracle.cost_sql if rule == "cost" else oracle.strict_sql)(stretched_sql(column, value_range), ["g"], rel, delta)
        total = "(SELECT total FROM costs)" if rule == "cost" else "(SELECT sum(take) FROM buckets)::BIGINT"
        parts.append(f"SELECT * FROM ({made} SELECT '{column}' AS \"column\", {value_range} AS value_range, '{rel}' AS rel, '{delta}' AS delta, (SELECT n FROM prof) AS rows, (SELECT {oracle.need_sql('(hi - lo)', 'n', 'eps', delta)} FROM prof) AS uniform, {total} AS {rule})")
    return " UNION ALL ".join(parts)


ERROR_SETTINGS = [(c, 1000, e, 0.95) for c in SKEWED for e in (0.05, 0.1, 0.2)]
RANGE_SETTINGS = [("value", r, e, 0.95) for r in (1000, 10_000, 100_000) for e in (0.05, 0.2, 0.5)]
CONFIDENCE_SETTINGS = [("value", 1000, 0.05, d) for d in (0.5, 0.75, 0.9, 0.95)]
BOUNDS = (0.01, 0.02, 0.05, 0.1, 0.15, 0.2)


def bound_sweep(w: Workload):
    def run(spark, sf_dir):
        out = None
        for rel in BOUNDS:
            sized = measures.sizes(w.rows(spark, sf_dir), w.keys, "v", ErrorTarget(rel=rel), ("uniform", "strict"))
            s = sized.agg(F.sum("rows").alias("rows"), F.sum("uniform").alias("uniform"), F.sum("strict").alias("strict")).withColumn("rel", F.lit(str(rel)))
            out = s if out is None else out.unionByName(s)
        return out

    return run


def bound_oracle(w: Workload) -> str:
    return " UNION ALL ".join(
        f"SELECT * FROM ({oracle.strict_sql(w.sql, w.keys, rel)} SELECT (SELECT sum(n) FROM prof)::BIGINT AS rows, (SELECT sum({oracle.need_sql('(hi - lo)', 'n', 'eps')}) FROM prof)::BIGINT AS uniform, (SELECT sum(take) FROM buckets)::BIGINT AS strict, '{rel}' AS rel)" for rel in BOUNDS
    )


def cost_rule(w: Workload):
    """The dearer rule beside uniform sampling."""

    def run(spark, sf_dir):
        r = measures.sampling_rate(measures.sizes(w.rows(spark, sf_dir), w.keys, "v", FIVE, ("uniform", "cost")), ("uniform", "cost"))
        return r.select("rows", "uniform", "cost", F.round("cost_rate", 6).alias("cost_rate"))

    return run


def cost_oracle(w: Workload) -> str:
    return f"""{oracle.cost_sql(w.sql, w.keys)}
SELECT rows::BIGINT AS rows, (SELECT sum({oracle.need_sql('(hi - lo)', 'n', 'eps')}) FROM prof)::BIGINT AS uniform, cost::BIGINT AS cost, round(cost / rows, 6) AS cost_rate
FROM (SELECT sum(n) AS rows FROM prof), (SELECT sum(total) AS cost FROM costs)"""


def sparse_picture(value: str):
    """Sparsity of a value: uniform rate at 20 % error, and where the rows lie."""

    def run(spark, sf_dir):
        df = spark.read.parquet(f"{sf_dir}/events.parquet").selectExpr("event_type", f"{value} AS v")
        return profile.sparsity(df, ["event_type"], "v", ErrorTarget(rel=0.2)).withColumn("uniform_rate", F.round("uniform_rate", 6)).withColumn("head_share", F.round("head_share", 6))

    return run


def sparse_oracle(value: str) -> str:
    return f"""WITH {oracle.profile_sql(f"SELECT event_type, {value} AS v FROM events", ["event_type"], 0.2)}
SELECT p.event_type, p.n, {oracle.need_sql('(p.hi - p.lo)', 'p.n', 'p.eps')} AS n_uniform, round({oracle.need_sql('(p.hi - p.lo)', 'p.n', 'p.eps')} / p.n, 6) AS uniform_rate,
  round((SELECT count(*) FROM base b WHERE b.event_type = p.event_type AND b.v <= p.lo + 0.1e0 * (p.hi - p.lo)) / p.n, 6) AS head_share FROM prof p"""


CENTS = "CAST(round(value * 100) AS BIGINT)"

QUERIES, ORACLES = {}, {}
for _w in ALL:
    _name = f"e06_{_w.name}" if _w in PRODUCTION else _w.name
    QUERIES[_name], ORACLES[_name] = answer_query(_w), answer_oracle(_w)
for _w in PRODUCTION:
    QUERIES[f"e06_sizes_{_w.name}"], ORACLES[f"e06_sizes_{_w.name}"] = size_query(_w), size_oracle(_w)
    QUERIES[f"e10_bounds_{_w.name}"], ORACLES[f"e10_bounds_{_w.name}"] = bound_sweep(_w), bound_oracle(_w)
    QUERIES[f"e06_cost_rule_{_w.name}"], ORACLES[f"e06_cost_rule_{_w.name}"] = cost_rule(_w), cost_oracle(_w)
QUERIES |= {
    "e01_sparse_value": sparse_picture(CENTS),
    "e01_sparse_square": sparse_picture(f"{CENTS} * {CENTS}"),
    "e03_zipf_error": skew_sizes(ERROR_SETTINGS),
    "e04_zipf_range": skew_sizes(RANGE_SETTINGS),
    "e05_zipf_confidence": skew_sizes(CONFIDENCE_SETTINGS),
    "e05_zipf_confidence_cost": skew_sizes(CONFIDENCE_SETTINGS, ("uniform", "cost")),
}
ORACLES |= {
    "e01_sparse_value": sparse_oracle(CENTS),
    "e01_sparse_square": sparse_oracle(f"{CENTS} * {CENTS}"),
    "e03_zipf_error": skew_oracle(ERROR_SETTINGS),
    "e04_zipf_range": skew_oracle(RANGE_SETTINGS),
    "e05_zipf_confidence": skew_oracle(CONFIDENCE_SETTINGS),
    "e05_zipf_confidence_cost": skew_oracle(CONFIDENCE_SETTINGS, "cost"),
}
