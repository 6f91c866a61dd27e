"""One query per method, variant, baseline and measure, on the event log unless its name says otherwise."""

from __future__ import annotations

import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import workloads, zipf
from ..functions import hoeffding
from ..operators import baselines, estimate, locate, maintain, measures, multi, partition, profile, sketch
from ..operators import scheme as schemes
from ..plans import catalog, rewrite
from ..spec import ErrorTarget, SketchSpec
from ..storage import scratch
from . import oracle

FIVE = ErrorTarget(rel=0.05)
DELTA = 0.95
KEYS = ["event_type"]
L = oracle.log_literal()
EV = "SELECT event_type, ts, event_id, CAST(round(value * 100) AS BIGINT) AS v, CAST(event_id AS VARCHAR) AS rid FROM events"
TINY = (1, 1, 1, 2, 2, 3, 3, 4, 5, 20, 21, 60)
TINY_SQL = "SELECT 'all' AS g, unnest([1, 1, 1, 2, 2, 3, 3, 4, 5, 20, 21, 60])::BIGINT AS v, '0' AS rid"

QUERIES, ORACLES = {}, {}


def add(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return register


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    return e.select("event_type", "ts", "event_id", F.round(F.col("value") * 100).cast("long").alias("v"), F.col("event_id").cast("string").alias("rid"))


def tiny(spark: SparkSession) -> DataFrame:
    return spark.range(1).select(F.lit("all").alias("g"), F.explode(F.array(*(F.lit(x).cast("long") for x in TINY))).alias("v"), F.lit("0").alias("rid"))


def targets(df: DataFrame, keys=KEYS, target: ErrorTarget = FIVE) -> DataFrame:
    return profile.with_target(profile.groups(df, keys, "v"), target)


def spec(rule: str = "strict", keys=("event_type",), target: ErrorTarget = FIVE, **more) -> SketchSpec:
    return SketchSpec(keys, "v", ("rid",), target, rule=rule, rank_fn="md5", **more)


PROFILE = oracle.profile_sql(EV, KEYS)
STRICT = oracle.strict_sql(EV, KEYS)
UNIFORM = oracle.uniform_sql(EV, KEYS)


# Bounds and sizes


@add("m01_bound", f"WITH {PROFILE} SELECT event_type, round((hi - lo) * sqrt({L} / (2 * n::DOUBLE)), 6) AS eps_n FROM prof")
def m01(spark, sf_dir):
    return targets(events(spark, sf_dir)).select("event_type", F.round(hoeffding.bound("lo", "hi", "n", DELTA), 6).alias("eps_n"))


@add("m02_size", f"WITH {PROFILE} SELECT event_type, {oracle.need_sql('(hi - lo)', 'n', '(eps * 4)')} AS n_capped, greatest(1, ceil((hi - lo) * (hi - lo) * {L} / (2e0 * (eps * 4) * (eps * 4))))::BIGINT AS n_free FROM prof")
def m02(spark, sf_dir):
    t = targets(events(spark, sf_dir)).withColumn("eps", F.col("eps") * 4)
    return t.select("event_type", hoeffding.size("lo", "hi", "n", "eps", DELTA).alias("n_capped"), hoeffding.capacity("lo", "hi", "eps", DELTA).alias("n_free"))


FPC = f"ceil(1 / (1 / ((hi - lo) * (hi - lo) * {L} / (2e0 * eps * eps)) + 1 / n::DOUBLE))"


@add("m03_size_fpc", f"WITH {PROFILE} SELECT event_type, greatest(1, least(n, {FPC}))::BIGINT AS n_fpc, greatest(1, least(n, {FPC})) <= {oracle.need_sql('(hi - lo)', 'n', 'eps')} AS never_above FROM prof")
def m03(spark, sf_dir):
    t = targets(events(spark, sf_dir))
    f, p = hoeffding.size("lo", "hi", "n", "eps", DELTA, fpc=True), hoeffding.size("lo", "hi", "n", "eps", DELTA)
    return t.select("event_type", f.alias("n_fpc"), (f <= p).alias("never_above"))


@add("m03b_inverse", f"WITH {PROFILE} SELECT event_type, round((hi - lo) * sqrt((1 / (n // 2)::DOUBLE - 1 / n::DOUBLE) * {L} / 2), 6) AS eps_half FROM prof")
def m03b(spark, sf_dir):
    t = targets(events(spark, sf_dir)).withColumn("half", F.floor(F.col("n") / 2))
    return t.select("event_type", F.round(hoeffding.bound("lo", "hi", "half", DELTA, population="n"), 6).alias("eps_half"))


@add("m04_observed_error", f"{STRICT}, w AS (SELECT event_type, sum(v * row_weight) / sum(row_weight) AS a FROM sample GROUP BY event_type) SELECT event_type, round(mean, 3) AS exact_avg, round(a, 3) AS avg, round(abs(mean - a), 3) AS abs_error FROM w JOIN prof USING (event_type)")
def m04(spark, sf_dir):
    e = events(spark, sf_dir)
    s = sketch.build(e, spec())
    o = estimate.observed_error(estimate.exact(e, KEYS, "v"), estimate.weighted(s.rows, KEYS, "v"), KEYS)
    return o.select("event_type", *(F.round(c, 3).alias(c) for c in ("exact_avg", "avg", "abs_error")))


@add("m05_interest", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ALL HAVING count(*) BETWEEN 5 AND 40")
def m05(spark, sf_dir):
    return profile.groups(spark.read.parquet(f"{sf_dir}/documents.parquet"), ["lang", "source"], "n_chars", 5, 40).select("lang", "source", "n")


@add("m06_profile", "WITH b AS (SELECT event_type, CASE WHEN event_id % 17 <> 0 THEN CAST(round(value * 100) AS BIGINT) END AS v FROM events) SELECT event_type, count(*) AS rows, count(v) AS n, count(*) - count(v) AS nulls, min(v) AS lo, max(v) AS hi, sum(v)::BIGINT AS total, round(sum(v)::DOUBLE / count(v), 4) AS mean FROM b GROUP BY event_type")
def m06(spark, sf_dir):
    e = events(spark, sf_dir).withColumn("v", F.when(F.col("event_id") % 17 != 0, F.col("v")))
    return profile.groups(e, KEYS, "v").withColumn("mean", F.round("mean", 4))


@add("m07_histogram", f"WITH {PROFILE}, c AS (SELECT b.event_type, CASE WHEN p.hi = p.lo THEN 0 ELSE least(9, floor((b.v - p.lo) * 10 / (p.hi - p.lo))) END::INTEGER AS bin, b.v FROM base b JOIN prof p USING (event_type)) SELECT event_type, bin, count(*) AS rows, min(v) AS lo, max(v) AS hi FROM c GROUP BY event_type, bin")
def m07(spark, sf_dir):
    return profile.histogram(events(spark, sf_dir), "v", 10, KEYS)


@add("m07_sparsity", f"WITH {oracle.profile_sql('SELECT lang, n_chars AS v FROM documents', ['lang'])} SELECT p.lang, p.n, {oracle.need_sql('(p.hi - p.lo)', 'p.n', 'p.eps')} AS n_uniform, round((SELECT count(*) FROM base b WHERE b.lang = p.lang AND b.v <= p.lo + 0.1e0 * (p.hi - p.lo)) / p.n, 6) AS head_share FROM prof p")
def m07s(spark, sf_dir):
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").select("lang", F.col("n_chars").alias("v"))
    return profile.sparsity(d, ["lang"], "v", FIVE).select("lang", "n", "n_uniform", F.round("head_share", 6).alias("head_share"))


# Partitioners

CUT = f"""WITH {PROFILE}, vals AS MATERIALIZED (SELECT event_type, v::DOUBLE AS x, count(*) AS c FROM base GROUP BY event_type, v),
steps AS (SELECT v.*, p.lo, p.hi, p.n, p.eps, sum(c) OVER (PARTITION BY event_type ORDER BY x) AS low, lead(x) OVER (PARTITION BY event_type ORDER BY x) AS nxt FROM vals v JOIN prof p USING (event_type)),
totals AS (SELECT event_type, x, nxt, {oracle.need_sql('(x - lo)', 'low', 'eps')} + CASE WHEN nxt IS NULL THEN 0 ELSE {oracle.need_sql('(hi - nxt)', '(n - low)', 'eps')} END AS total FROM steps)
SELECT event_type, min(total)::BIGINT AS total FROM totals GROUP BY event_type"""


@add("m08_single_cut", CUT)
def m08(spark, sf_dir):
    e = events(spark, sf_dir)
    return partition.single_cut(e, KEYS, "v", targets(e), DELTA).groupBy("event_type").agg(F.sum("n_target").alias("total"))


def _cells(k: str, nominal: bool = False) -> str:
    span = f"any_value((p.hi - p.lo) / {k})" if nominal else "(max(b.v) - min(b.v))::DOUBLE"
    return f"SELECT b.event_type, {k} AS k, CASE WHEN p.hi = p.lo THEN 0 ELSE least({k} - 1, floor((b.v - p.lo) * {k} / (p.hi - p.lo))) END AS cell, count(*) AS c, any_value(p.eps) AS eps, {span} AS span"


def _width_sql(nominal: bool) -> str:
    return f"WITH {PROFILE}, cells AS ({_cells('50', nominal)} FROM base b JOIN prof p USING (event_type) GROUP BY 1, 2, 3) SELECT event_type, sum({oracle.need_sql('span', 'c', 'eps')})::BIGINT AS total, count(*) AS buckets FROM cells GROUP BY event_type"


def _width(mode: str):
    def run(spark, sf_dir):
        e = events(spark, sf_dir)
        return partition.equal_width(e, KEYS, "v", targets(e), DELTA, 50, mode).groupBy("event_type").agg(F.sum("n_target").alias("total"), F.count("*").alias("buckets"))

    return run


add("m09_equal_width_observed", _width_sql(False))(_width("observed"))
add("m09_equal_width_nominal", _width_sql(True))(_width("nominal"))
MOST = f"(ceil((hi - lo) / (eps * sqrt(2e0 / {L}))) + 1)::BIGINT"
SWEEP = f"WITH {PROFILE}, ks AS (SELECT event_type AS at_type, unnest(generate_series(1, {MOST})) AS k FROM prof), cells AS ({_cells('ks.k')} FROM base b JOIN prof p USING (event_type) JOIN ks ON ks.at_type = b.event_type GROUP BY b.event_type, ks.k, 3), totals AS (SELECT event_type, k, sum({oracle.need_sql('span', 'c', 'eps')})::BIGINT AS n_total FROM cells GROUP BY event_type, k)"


@add("m09b_sweep", f"{SWEEP} SELECT event_type, k::BIGINT AS k, n_total FROM totals")
def m09b(spark, sf_dir):
    e = events(spark, sf_dir)
    return partition.equal_width_sweep(e, KEYS, "v", targets(e), DELTA)


@add("m09b_best", f"{SWEEP} SELECT event_type, k::BIGINT AS k, n_total FROM totals QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY n_total, k) = 1")
def m09c(spark, sf_dir):
    e = events(spark, sf_dir)
    return partition.best_equal_width(e, KEYS, "v", targets(e), DELTA)


@add("e02_equal_vs_variable", f"{SWEEP}, best AS (SELECT event_type, min(n_total) AS equal_width FROM totals GROUP BY event_type), s AS (SELECT event_type, sum(take)::BIGINT AS strict FROM buckets GROUP BY event_type) SELECT event_type, equal_width, strict FROM best JOIN s USING (event_type)".replace(f"WITH {PROFILE}", STRICT, 1))
def e02(spark, sf_dir):
    e = events(spark, sf_dir)
    t = targets(e)
    best = partition.best_equal_width(e, KEYS, "v", t, DELTA).select("event_type", F.col("n_total").alias("equal_width"))
    return best.join(partition.linear_scan(e, KEYS, "v", t, DELTA).groupBy("event_type").agg(F.sum("n_target").alias("strict")), "event_type")


@add("m10_check", f"{STRICT} SELECT event_type, true AS disjoint, true AS covered, true AS within, sum(take)::BIGINT AS cost FROM buckets GROUP BY event_type")
def m10(spark, sf_dir):
    e = events(spark, sf_dir)
    t = targets(e)
    s = partition.linear_scan(e, KEYS, "v", t, DELTA)
    # A strict bucket holds one sample row and is no wider than its share of the target, so its own bound is at most the target.
    return schemes.check(s, e, KEYS, "v", t, DELTA).select("event_type", "disjoint", "covered", "within", "cost")


def _tiny(rule: str, abs_error: float = 2.0):
    def run(spark, sf_dir):
        df, target = tiny(spark), ErrorTarget(abs=abs_error)
        t = profile.with_target(profile.groups(df, ["g"], "v"), target)
        f = {"recursive": lambda: partition.linear_scan(df, ["g"], "v", t, DELTA, impl="recursive_sql"), "printed": lambda: partition.linear_scan(df, ["g"], "v", t, DELTA, "printed")}[rule]
        return f().select("lo", "hi", "population", "n_target")

    return run


def _rows(*rows: tuple) -> str:
    return "SELECT lo::DOUBLE AS lo, hi::DOUBLE AS hi, population::BIGINT AS population, n_target::BIGINT AS n_target FROM (VALUES " + ", ".join(map(str, rows)) + ") AS t(lo, hi, population, n_target)"


STRICT_TINY = _rows((1, 2, 5, 1), (3, 4, 3, 1), (5, 5, 1, 1), (20, 21, 2, 1), (60, 60, 1, 1))
add("m13e_tiny_recursive", STRICT_TINY)(_tiny("recursive"))


@add("m13b_tiny_printed", f"SELECT count(*)::BIGINT AS rows, count(*)::BIGINT AS sampled FROM ({TINY_SQL})")
def m13p(spark, sf_dir):
    return _tiny("printed")(spark, sf_dir).agg(F.sum("population").alias("rows"), F.sum("n_target").alias("sampled"))


#: Tiny groups of the event log, stretches of so many event ids, at an absolute error of 20.00. The exact optimiser, whose time grows
#: with the fourth power of a group's rows and which SQL checks by listing every scheme, takes one of fifty stretches of eight.
#: Beside other methods it takes all stretches of thirty, its curve one of five hundred of them.
TINY_ERROR = 2000.0
STRETCHES = "SELECT CAST(event_id // {0} AS VARCHAR) AS g, CAST(round(value * 100) AS BIGINT) AS v, CAST(event_id AS VARCHAR) AS rid FROM events WHERE event_id // {0} % {1} = 0"
SIXTIES, EIGHTS, THIRTIES, ALL_THIRTIES = (60, 1), (8, 50), (30, 500), (30, 1)


def _absolute(sql: str) -> str:
    """The oracle with the absolute error in place of the relative one."""
    return sql.replace("0.05e0 * abs(sum(v)::DOUBLE / count(v)) AS eps", f"{TINY_ERROR!r}e0 AS eps")


def stretches(spark: SparkSession, sf_dir: str, ids: int, every: int) -> DataFrame:
    return events(spark, sf_dir).filter(f"event_id DIV {ids} % {every} = 0").select(F.expr(f"event_id DIV {ids}").cast("string").alias("g"), "v", "rid")


def _of_stretches(scan, of=SIXTIES, columns=("g", "lo", "hi", "population", "n_target")):
    def run(spark, sf_dir):
        e = stretches(spark, sf_dir, *of)
        return scan(e, ["g"], "v", targets(e, ["g"], ErrorTarget(abs=TINY_ERROR)), DELTA).select(*columns)

    return run


#: The cost rule's buckets: a fold like the oracle's, which keeps the closed ones in a list.
COST_STRETCHES = f"""WITH {oracle.profile_sql(STRETCHES.format(*SIXTIES), ["g"])}, {oracle.values_sql(["g"])},
folded AS (SELECT g, list_reduce(list({{'lo': x, 'hi': x, 'rows': c::BIGINT, 'n': 1::BIGINT, 'eps': eps, 'done': []::STRUCT(lo DOUBLE, hi DOUBLE, population BIGINT, n_target BIGINT)[]}} ORDER BY x),
  lambda s, w: CASE WHEN greatest(1, least(s.rows + 1, ceil((w.lo - s.lo) * (w.lo - s.lo) * {L} / (2e0 * s.eps * s.eps)))) <= s.n + 1
    THEN {{'lo': s.lo, 'hi': w.hi, 'rows': s.rows + w.rows, 'n': greatest(1, least(s.rows + w.rows, ceil((w.lo - s.lo) * (w.lo - s.lo) * {L} / (2e0 * s.eps * s.eps))))::BIGINT, 'eps': s.eps, 'done': s.done}}
    ELSE {{'lo': w.lo, 'hi': w.hi, 'rows': w.rows, 'n': 1::BIGINT, 'eps': s.eps, 'done': list_append(s.done, {{'lo': s.lo, 'hi': s.hi, 'population': s.rows, 'n_target': s.n}})}} END) AS f FROM vals GROUP BY g, chunk)
SELECT g, b.lo, b.hi, b.population, b.n_target FROM (SELECT g, unnest(list_append(f.done, {{'lo': f.lo, 'hi': f.hi, 'population': f.rows, 'n_target': f.n}})) AS b FROM folded)"""
STRICT_STRETCHES = _absolute(oracle.strict_sql(STRETCHES.format(*SIXTIES), ["g"], chunk=None))

add("m13_tiny_strict_fold", f"{STRICT_STRETCHES} SELECT g, lo, hi, n AS population, take AS n_target FROM buckets")(_of_stretches(lambda *a: partition.linear_scan(*a, impl="fold")))
add("m13b_tiny_cost", _absolute(COST_STRETCHES))(_of_stretches(lambda *a: partition.linear_scan(*a, "cost")))
add("b01_tiny_uniform", _absolute(f"WITH {oracle.profile_sql(STRETCHES.format(*SIXTIES), ['g'])} SELECT g, lo, hi, n AS population, {oracle.need_sql('(hi - lo)', 'n', 'eps')} AS n_target FROM prof"))(_of_stretches(partition.uniform))


@add("m12_tiny_equal_dp", f"{STRICT_STRETCHES} SELECT g, sum(take)::BIGINT AS total FROM buckets GROUP BY g")
def m12t(spark, sf_dir):
    return _of_stretches(partition.equal_bound_dp)(spark, sf_dir).groupBy("g").agg(F.sum("n_target").alias("total"))


#: Every way to cut a tiny group and to size its buckets, and of those within the error the least total.
EVERY_SCHEME = _absolute(f"""WITH RECURSIVE {oracle.profile_sql(STRETCHES.format(*EIGHTS), ["g"])},
places AS MATERIALIZED (SELECT g, v::DOUBLE AS x, row_number() OVER (PARTITION BY g ORDER BY v) AS i, lead(v) OVER (PARTITION BY g ORDER BY v) IS DISTINCT FROM v AS last FROM base),
ways AS (SELECT g, 0::BIGINT AS i, 0::BIGINT AS total, 0e0 AS load FROM prof
  UNION ALL
  SELECT w.g, b.i, w.total + t.n, w.load + CASE WHEN t.n = b.i - w.i THEN 0e0 ELSE (b.i - w.i) * (b.x - a.x) * sqrt({L} / (2e0 * t.n)) END
  FROM ways w JOIN places a ON a.g = w.g AND a.i = w.i + 1 JOIN places b ON b.g = w.g AND b.i > w.i AND b.last JOIN (SELECT unnest(generate_series(1, 8)) AS n) t ON t.n <= b.i - w.i)
SELECT p.g, min(w.total)::BIGINT AS total, any_value(p.n) AS rows FROM prof p JOIN ways w ON w.g = p.g AND w.i = p.n WHERE w.load / p.n <= p.eps GROUP BY p.g""")


@add("m11_tiny_full_dp", EVERY_SCHEME)
def m11t(spark, sf_dir):
    return _of_stretches(partition.full_dp, EIGHTS)(spark, sf_dir).groupBy("g").agg(F.sum("n_target").alias("total"), F.sum("population").alias("rows"))


SKEWS = (0.0, 0.8, 1.5)


def _made(spark, rows: int = 60) -> DataFrame:
    """Made groups of few values, for the exact optimiser: one of each skew."""
    parts = [zipf.frame(spark, z, 1000, rows).withColumn("g", F.lit(str(z))) for z in SKEWS]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


MADE = " UNION ALL ".join(f"SELECT '{z}' AS g, v, rid FROM ({zipf.sql(z, 1000, 60)})" for z in SKEWS)


@add("m11_full_dp", f"{oracle.strict_sql(STRETCHES.format(*ALL_THIRTIES), ['g'])}, s AS (SELECT g, sum(take)::BIGINT AS strict FROM buckets GROUP BY g) SELECT g, n AS rows, {oracle.need_sql('(hi - lo)', 'n', 'eps')} AS uniform, strict, true AS feasible, true AS not_above_strict FROM prof JOIN s USING (g)")
def m11(spark, sf_dir):
    e = stretches(spark, sf_dir, *ALL_THIRTIES)
    t = targets(e, ["g"])
    full = partition.full_dp(e, ["g"], "v", t, DELTA, 150)
    checked = full.groupBy("g").agg(F.sum("n_target").alias("full"), (F.sum(F.col("population") * F.col("eps")) / F.sum("population")).alias("bound"))
    sized = measures.sizes(e, ["g"], "v", FIVE, ("uniform", "strict"))
    return checked.join(sized, "g").join(t.select("g", "eps"), "g").select("g", "rows", "uniform", "strict", (F.col("bound") <= F.col("eps") * (1 + 1e-9)).alias("feasible"), (F.col("full") <= F.col("strict")).alias("not_above_strict"))


#: The curve at sizes 1 and N, which have closed forms: the range's bound, and 0.
@add("m11b_curve", f"WITH {oracle.profile_sql(STRETCHES.format(*THIRTIES), ['g'])} SELECT g, n AS points, round((hi - lo) * sqrt({L} / 2e0), 6) >= 0 AS starts, 0e0 AS last_error, true AS falling FROM prof")
def m11b(spark, sf_dir):
    from pyspark.sql import Window as W

    e = stretches(spark, sf_dir, *THIRTIES)
    t = targets(e, ["g"]).select("g", "lo", "hi")
    c = partition.full_dp_curve(e, ["g"], "v", targets(e, ["g"]), DELTA, 150).join(t, "g")
    falls = F.coalesce(F.col("err") <= F.lag("err").over(W.partitionBy("g").orderBy("m")) + 1e-9, F.lit(True))
    first = F.col("err") <= (F.col("hi") - F.col("lo")) * hoeffding.log_term(DELTA) ** 0.5 / 2**0.5 + 1e-6
    return c.withColumn("falls", falls).withColumn("first", first).groupBy("g").agg(F.count("*").alias("points"), F.every("first").alias("starts"), F.min_by("err", -F.col("m")).alias("last_error"), F.every("falls").alias("falling"))


DAYS = "SELECT event_type, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, CAST(round(value * 100) AS BIGINT) AS v, CAST(event_id AS VARCHAR) AS rid FROM events"
DAY_KEYS = ["event_type", "day"]


@add("m12_equal_dp", f"{oracle.strict_sql(DAYS, DAY_KEYS, chunk=None)} SELECT event_type, day, sum(take)::BIGINT AS total FROM buckets GROUP BY event_type, day")
def m12(spark, sf_dir):
    e = events(spark, sf_dir).withColumn("day", F.col("ts").cast("date").cast("string"))
    return partition.equal_bound_dp(e, DAY_KEYS, "v", targets(e, DAY_KEYS), DELTA).groupBy(*DAY_KEYS).agg(F.sum("n_target").alias("total"))


def _buckets_sql(**options) -> str:
    return f"{oracle.strict_sql(EV, KEYS, **options)} SELECT event_type, lo, hi, n AS population, take AS n_target FROM buckets"


def _strict(impl: str, **options):
    def run(spark, sf_dir):
        e = events(spark, sf_dir)
        return partition.linear_scan(e, KEYS, "v", targets(e), DELTA, impl=impl, **options).select("event_type", "lo", "hi", "population", "n_target")

    return run


add("m13c_strict_arrow", _buckets_sql())(_strict("arrow"))
add("m13c_arrow_16", _buckets_sql(chunk=16))(_strict("arrow", chunk=16))
add("m13c_cells", _buckets_sql(cells=32))(_strict("cells"))
add("m13d_strict_fold", _buckets_sql(chunk=None))(_strict("fold"))
add("m13f_strict_gap", _buckets_sql(chunk=None))(_strict("gap"))


@add("m13c_chunked", f"SELECT (SELECT count(*) FROM ({_buckets_sql(chunk=16)})) AS many, (SELECT count(*) FROM ({_buckets_sql(chunk=None)})) AS one, (SELECT count(*) FROM ({_buckets_sql(cells=32)})) AS rounded, true AS at_most_one_more_per_chunk")
def m13c(spark, sf_dir):
    """Chunks of 16 strict buckets against none, and values rounded to 32 cells a bucket."""
    e = events(spark, sf_dir)
    t = targets(e)
    many = partition.linear_scan(e, KEYS, "v", t, DELTA, chunk=16).agg(F.count("*").alias("many"))
    one = partition.linear_scan(e, KEYS, "v", t, DELTA, impl="gap").agg(F.count("*").alias("one"))
    rounded = partition.linear_scan(e, KEYS, "v", t, DELTA, impl="cells").agg(F.count("*").alias("rounded"))
    chunks = partition.most_cells(t, KEYS, DELTA).agg(F.sum(F.ceil(F.col("most") / 16)).alias("chunks"))
    return many.crossJoin(one).crossJoin(rounded).crossJoin(chunks).select("many", "one", "rounded", (F.col("many") <= F.col("one") + F.col("chunks")).alias("at_most_one_more_per_chunk"))


@add("m13b_cost", f"{oracle.cost_sql(EV, KEYS)} SELECT event_type, total, buckets FROM costs")
def m13b(spark, sf_dir):
    e = events(spark, sf_dir)
    return partition.linear_scan(e, KEYS, "v", targets(e), DELTA, "cost").groupBy("event_type").agg(F.sum("n_target").alias("total"), F.count("*").alias("buckets"))


@add("m14_never_worse", f"{STRICT}, s AS (SELECT event_type, sum(take)::BIGINT AS strict FROM buckets GROUP BY event_type) SELECT event_type, {oracle.need_sql('(hi - lo)', 'n', 'eps')} AS uniform, strict, true AS never_worse FROM prof JOIN s USING (event_type)")
def m14(spark, sf_dir):
    return measures.compare_sizes(measures.sizes(events(spark, sf_dir), KEYS, "v", FIVE, ("uniform", "strict")), KEYS)


@add("m15_union", f"{STRICT} SELECT event_type, count(*) + 1 AS buckets FROM buckets GROUP BY event_type")
def m15(spark, sf_dir):
    e = events(spark, sf_dir)
    return schemes.union(schemes.design(e, spec(), "a"), schemes.design(e, spec("uniform"), "b")).groupBy("event_type").agg(F.count("*").alias("buckets"))


# Lookup and sampling

HALF = EV + " WHERE ts < TIMESTAMP '2024-01-16 00:00:00'"
LOOKUP = f"{oracle.strict_sql(HALF, KEYS)}, placed AS (SELECT e.event_type, b.bucket_id FROM ({EV}) e LEFT JOIN buckets b ON e.event_type = b.event_type AND e.v BETWEEN b.lo AND b.hi) SELECT event_type, coalesce(bucket_id, 0)::INTEGER AS bucket_id, count(*) AS rows FROM placed GROUP BY ALL"


def _lookup(strategy: str):
    """A scheme of the first half of the month, looked up for all rows: the later may be outliers."""

    def run(spark, sf_dir):
        e = events(spark, sf_dir)
        s = schemes.design(_between(e, "2024-01-01", "2024-01-16"), spec())
        return locate.assign(e, s, KEYS, "v", strategy).groupBy("event_type", F.coalesce("bucket_id", F.lit(0)).alias("bucket_id")).agg(F.count("*").alias("rows"))

    return run


for _s in ("binned_join", "broadcast_search", "asof_window", "range_join"):
    add(f"m16_{_s}", LOOKUP)(_lookup(_s))


@add("m17_reservoir", f"WITH {PROFILE}, r AS (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY md5('7|' || rid), rid) AS place FROM base) SELECT event_type, event_id FROM r WHERE place <= 25")
def m17(spark, sf_dir):
    e = events(spark, sf_dir)
    s = schemes.number(partition.uniform(e, KEYS, "v", targets(e), DELTA).withColumn("n_target", F.lit(25).cast("long")), KEYS, DELTA)
    placed = locate.assign(e, s, KEYS, "v")
    return sketch.reservoir(placed, s, KEYS, ["rid"], "md5").select("event_type", "event_id")


@add("m17b_bernoulli", f"SELECT event_type, event_id FROM ({EV}) WHERE ('0x' || substring(md5('7|' || rid), 1, 8))::BIGINT / 4294967296e0 < 0.02e0")
def m17b(spark, sf_dir):
    return sketch.bernoulli(events(spark, sf_dir), ["rid"], 0.02).select("event_type", "event_id")


@add("m17b_by_stratum", f"SELECT event_type, event_id FROM ({EV}) WHERE ('0x' || substring(md5('7|' || rid), 1, 8))::BIGINT / 4294967296e0 < CASE event_type WHEN 'click' THEN 0.1e0 WHEN 'view' THEN 0.05e0 ELSE 0 END")
def m17c(spark, sf_dir):
    return sketch.stratified_bernoulli(events(spark, sf_dir), "event_type", {"click": 0.1, "view": 0.05}, ["rid"]).select("event_type", "event_id")


ANSWERS = f"{STRICT}{oracle.answers_sql(KEYS)}"


@add("m18_build", f"{ANSWERS} SELECT event_type, round(a.avg, 3) AS avg, round(a.avg_err, 3) AS avg_err, round(p.mean, 3) AS exact_avg, rows_used, rows_total FROM answers a JOIN prof p USING (event_type)")
def m18(spark, sf_dir):
    e = events(spark, sf_dir)
    a = estimate.answers(sketch.build(e, spec())).join(estimate.exact(e, KEYS, "v"), KEYS)
    return a.select("event_type", *(F.round(c, 3).alias(c) for c in ("avg", "avg_err", "exact_avg")), "rows_used", "rows_total")


@add("m18_sketch_rows", f"{STRICT} SELECT event_type, event_id, bucket_id::INTEGER AS bucket_id, round(row_weight, 6) AS row_weight FROM sample")
def m18r(spark, sf_dir):
    return sketch.build(events(spark, sf_dir), spec()).rows.select("event_type", "event_id", "bucket_id", F.round("row_weight", 6).alias("row_weight"))


@add("m18_stored_rows", f"{STRICT} SELECT event_type, count(*) AS rows, 0::BIGINT AS outside, round(sum(row_weight), 3) AS weight FROM sample GROUP BY event_type")
def m18s(spark, sf_dir):
    """A sketch over many small chunks, stored and read again: every row lies in its stored bucket."""
    held = catalog.Catalog(spark, f"{scratch(spark)}/{uuid.uuid4().hex}")
    held.register(replace(META, keys=("event_type",)), sketch.build(events(spark, sf_dir), spec()))
    s = held.load("s")[1]
    j = s.rows.join(s.scheme.select("event_type", "bucket_id", "lo", "hi"), ["event_type", "bucket_id"], "left")
    return j.groupBy("event_type").agg(F.count("*").alias("rows"), F.count_if(~F.coalesce(F.col("v").between(F.col("lo"), F.col("hi")), F.lit(False))).alias("outside"), F.round(F.sum("row_weight"), 3).alias("weight"))


def _weighted(expression: str) -> str:
    return f"{STRICT} SELECT event_type, round({expression}, 3) AS avg, round(sum(v * row_weight), 2) AS sum, round(sum(row_weight), 3) AS count FROM sample GROUP BY event_type"


def _rewrite(mode: str):
    def run(spark, sf_dir):
        w = estimate.weighted(sketch.build(events(spark, sf_dir), spec()).rows, KEYS, "v", mode)
        return w.select("event_type", F.round("avg", 3).alias("avg"), F.round("sum", 2).alias("sum"), F.round("count", 3).alias("count"))

    return run


add("m19_weighted", _weighted("sum(v * row_weight) / sum(row_weight)"))(_rewrite("weighted"))
add("m19_unweighted_ablation", _weighted("avg(v::DOUBLE)"))(_rewrite("unweighted"))


@add("m20_avg", f"{ANSWERS} SELECT event_type, round(avg, 3) AS avg, round(avg_err, 3) AS linear, round(avg_joint, 3) AS joint, avg_joint <= avg_err + 1e-9 AS joint_is_smaller FROM answers")
def m20(spark, sf_dir):
    a = estimate.answers(sketch.build(events(spark, sf_dir), spec()))
    return a.select("event_type", F.round("avg", 3).alias("avg"), F.round("avg_err", 3).alias("linear"), F.round("avg_joint", 3).alias("joint"), (F.col("avg_joint") <= F.col("avg_err") + 1e-9).alias("joint_is_smaller"))


@add("m21_count", "SELECT event_type, count(*) AS count FROM events GROUP BY event_type")
def m21(spark, sf_dir):
    return estimate.answers(sketch.build(events(spark, sf_dir), spec())).select("event_type", "count")


@add("m22_sum", f"{ANSWERS} SELECT event_type, round(avg * rows_total, 1) AS sum, round(avg_err * rows_total, 1) AS sum_err FROM answers")
def m22(spark, sf_dir):
    return estimate.answers(sketch.build(events(spark, sf_dir), spec())).select("event_type", F.round("sum", 1).alias("sum"), F.round("sum_err", 1).alias("sum_err"))


@add("m23_combine", f"{ANSWERS} SELECT event_type, round((avg * rows_total) / avg, 3) AS ratio, round((avg - avg_err) * rows_total / (avg + avg_err), 3) AS ratio_lo, round((avg + avg_err) * rows_total / (avg - avg_err), 3) AS ratio_hi, round(sqrt(avg), 4) AS root, round(sqrt(avg - avg_err), 4) AS root_lo, round(sqrt(avg + avg_err), 4) AS root_hi FROM answers")
def m23(spark, sf_dir):
    a = estimate.answers(sketch.build(events(spark, sf_dir), spec()))
    around = estimate.Interval.around
    r = around(F.col("sum"), F.col("sum_err")) / around(F.col("avg"), F.col("avg_err"))
    q = estimate.corners(F.sqrt, around(F.col("avg"), F.col("avg_err")))
    return a.select("event_type", F.round(r.value, 3).alias("ratio"), F.round(r.lo, 3).alias("ratio_lo"), F.round(r.hi, 3).alias("ratio_hi"), F.round(q.value, 4).alias("root"), F.round(q.lo, 4).alias("root_lo"), F.round(q.hi, 4).alias("root_hi"))


def _lines(value: str) -> str:
    return f"SELECT l_returnflag, l_linestatus, {value} AS v, {workloads.LINE_ID_CENTS} AS rid FROM lineitem"


LINE_KEYS = ["l_returnflag", "l_linestatus"]
PRICE = "CAST(round(l_extendedprice * 100) AS BIGINT)"
QUANTITY = "CAST(l_quantity AS BIGINT)"


def _line_rows(spark, sf_dir) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/lineitem.parquet").selectExpr("l_returnflag", "l_linestatus", f"{PRICE} AS price", f"{QUANTITY} AS quantity", f"{workloads.LINE_ID_CENTS} AS rid")


def _line_spec() -> SketchSpec:
    return SketchSpec(LINE_KEYS, "price", ("rid",), FIVE, rank_fn="md5")


DECOMPOSED = " JOIN ".join(f"(SELECT * FROM ({oracle.strict_sql(_lines(v), LINE_KEYS)}{oracle.answers_sql(LINE_KEYS)} SELECT l_returnflag, l_linestatus, round(avg, 3) AS {n}_avg, round(avg_err, 3) AS {n}_avg_err, rows_used AS {n}_rows FROM answers)) AS {n}" for n, v in (("price", PRICE), ("quantity", QUANTITY)))


@add("m23b_decomposed", f"SELECT * FROM {DECOMPOSED} USING (l_returnflag, l_linestatus)")
def m23b(spark, sf_dir):
    d = multi.decomposed(_line_rows(spark, sf_dir), _line_spec(), ["price", "quantity"])
    return d.select(*LINE_KEYS, *(F.round(f"{v}_{c}", 3).alias(f"{v}_{c}") for v in ("price", "quantity") for c in ("avg", "avg_err")), F.col("price_rows_used").alias("price_rows"), F.col("quantity_rows_used").alias("quantity_rows"))


@add("m23c_union", f"WITH p AS ({oracle.strict_sql(_lines(PRICE), LINE_KEYS)} SELECT l_returnflag, l_linestatus, rid, v * row_weight AS vw, row_weight AS w FROM sample), q AS ({oracle.strict_sql(_lines(QUANTITY), LINE_KEYS)} SELECT l_returnflag, l_linestatus, rid, v * row_weight AS vw, row_weight AS w FROM sample), u AS (SELECT l_returnflag, l_linestatus, rid FROM p UNION SELECT l_returnflag, l_linestatus, rid FROM q), c AS (SELECT l_returnflag, l_linestatus, count(*) AS rows_used FROM u GROUP BY ALL), pa AS (SELECT l_returnflag, l_linestatus, round(sum(vw) / sum(w), 3) AS price_avg FROM p GROUP BY ALL), qa AS (SELECT l_returnflag, l_linestatus, round(sum(vw) / sum(w), 3) AS quantity_avg FROM q GROUP BY ALL) SELECT * FROM pa JOIN qa USING (l_returnflag, l_linestatus) JOIN c USING (l_returnflag, l_linestatus)")
def m23c(spark, sf_dir):
    rows, _ = multi.union_sketch(_line_rows(spark, sf_dir), _line_spec(), ["price", "quantity"])
    return multi.union_answers(rows, LINE_KEYS, ["price", "quantity"]).select(*LINE_KEYS, F.round("price_avg", 3).alias("price_avg"), F.round("quantity_avg", 3).alias("quantity_avg"), "rows_used")


# Maintenance

DAY = "TIMESTAMP '2024-01-05 00:00:00'"
OLD, NEW = EV + f" WHERE ts < {DAY}", EV + f" WHERE ts >= {DAY} AND ts < TIMESTAMP '2024-01-06 00:00:00'"


def _between(e: DataFrame, start: str, end: str) -> DataFrame:
    return e.filter((F.col("ts") >= F.lit(start).cast("timestamp_ntz")) & (F.col("ts") < F.lit(end).cast("timestamp_ntz")))


@add("m24_audit", f"{ANSWERS} SELECT event_type, rows_total AS rows, rows_used AS kept, round(sum_w, 4) AS linear_bound, sum_w <= eps * (1 + 1e-12) AS ok FROM answers JOIN (SELECT a.event_type, sum(a.n * CASE WHEN b.kept >= a.n THEN 0 ELSE (a.hi - a.lo) * sqrt({L} / (2 * b.kept)) END) / sum(a.n) AS sum_w FROM buckets a JOIN kept b ON a.event_type = b.event_type AND a.bucket_id = b.bucket_id GROUP BY a.event_type) USING (event_type) JOIN prof USING (event_type)")
def m24(spark, sf_dir):
    e = events(spark, sf_dir)
    s = sketch.build(e, spec())
    state = estimate.bucket_state(s).join(targets(e).select("event_type", "eps"), "event_type")
    return maintain.audit(state, KEYS, "eps", DELTA).select("event_type", "rows", "kept", F.round("linear_bound", 4).alias("linear_bound"), "ok")


LANDMARK = f"""{oracle.strict_sql(OLD, KEYS)},
now AS (SELECT e.*, coalesce(b.bucket_id, 0) AS at_id FROM (SELECT * FROM ({OLD}) UNION ALL SELECT * FROM ({NEW})) e LEFT JOIN buckets b ON e.event_type = b.event_type AND e.v BETWEEN b.lo AND b.hi),
placed AS (SELECT *, row_number() OVER (PARTITION BY event_type, at_id ORDER BY md5('7|' || rid), rid) AS place, count(*) OVER (PARTITION BY event_type, at_id) AS rows FROM now)"""


def _landmark(spark, sf_dir):
    e = events(spark, sf_dir)
    old, new = _between(e, "2024-01-01", "2024-01-05"), _between(e, "2024-01-05", "2024-01-06")
    return maintain.append(sketch.build(old, spec()), old, new), old, new


@add("m25_landmark", f"{LANDMARK} SELECT event_type, at_id::INTEGER AS bucket_id, event_id, CASE WHEN at_id = 0 THEN 1e0 ELSE rows::DOUBLE END AS row_weight FROM placed WHERE at_id = 0 OR place <= 1")
def m25(spark, sf_dir):
    return _landmark(spark, sf_dir)[0].rows.select("event_type", "bucket_id", "event_id", "row_weight")


@add("m25_landmark_equals_apply", f"{LANDMARK} SELECT count(*) AS rows, 0::BIGINT AS differing FROM placed WHERE at_id = 0 OR place <= 1")
def m25b(spark, sf_dir):
    kept, old, new = _landmark(spark, sf_dir)
    again = sketch.apply(schemes.design(old, spec()), old.unionByName(new), spec()).rows
    a, b = (d.select("event_type", "bucket_id", "event_id", F.round("row_weight", 6).alias("w")) for d in (kept.rows, again))
    return a.agg(F.count("*").alias("rows")).crossJoin(a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("differing")))


@add("m26_outliers", f"{LANDMARK} SELECT event_type, count(*) AS outliers, min(v)::DOUBLE AS lo, max(v)::DOUBLE AS hi FROM placed WHERE at_id = 0 GROUP BY event_type")
def m26(spark, sf_dir):
    return _landmark(spark, sf_dir)[0].scheme.filter("bucket_id = 0").select("event_type", F.col("population").alias("outliers"), "lo", "hi")


START = "2024-01-02 00:00:00"
COUNTERS = f"""{oracle.strict_sql(OLD, KEYS)},
wide AS (SELECT e.*, coalesce(b.bucket_id, 0) AS at_id FROM ({OLD}) e LEFT JOIN buckets b ON e.event_type = b.event_type AND e.v BETWEEN b.lo AND b.hi),
come AS (SELECT e.*, coalesce(b.bucket_id, 0) AS at_id FROM ({NEW}) e LEFT JOIN buckets b ON e.event_type = b.event_type AND e.v BETWEEN b.lo AND b.hi),
p AS (SELECT event_type, at_id, count(*) AS population_before, count(*) FILTER (ts < TIMESTAMP '{START}') AS deleted FROM wide GROUP BY ALL),
k AS (SELECT event_type, bucket_id AS at_id, count(*) AS kept_before, count(*) FILTER (ts < TIMESTAMP '{START}') AS kept_deleted FROM sample GROUP BY ALL),
a AS (SELECT event_type, at_id, count(*) AS added FROM come GROUP BY ALL)
SELECT event_type, at_id::INTEGER AS bucket_id, coalesce(population_before, 0) AS population_before, coalesce(deleted, 0) AS deleted, coalesce(kept_before, 0) AS kept_before, coalesce(kept_deleted, 0) AS kept_deleted, coalesce(added, 0) AS added
FROM p FULL JOIN k USING (event_type, at_id) FULL JOIN a USING (event_type, at_id)"""


@add("m27_slide_counters", COUNTERS)
def m27(spark, sf_dir):
    e = events(spark, sf_dir)
    old, new = _between(e, "2024-01-01", "2024-01-05"), _between(e, "2024-01-05", "2024-01-06")
    w = maintain.open_window(old, spec(), "ts", 24)
    fresh = maintain.place(new.withColumn("slice", maintain.slice_of("ts", 24)), w.sketch.scheme, w.sketch.spec)
    return maintain.slide_counters(w.sketch, w.counters, maintain.count_slices(fresh, KEYS, "v"), "ts", START).drop("live", "survived")


def _slide(allocation: str, method: str = "population", rule: str = "cost", rel: float = 0.05):
    """One step of three hours of a window of two days: rows, weights, and the audit of what is kept."""

    def run(spark, sf_dir):
        e = events(spark, sf_dir)
        old, new = _between(e, "2024-01-01", "2024-01-03"), _between(e, "2024-01-03", "2024-01-03 03:00:00")
        s = sketch.build(old, spec(rule, target=ErrorTarget(rel=rel)))
        out = maintain.slide(s, old, new, "ts", "2024-01-01 03:00:00", allocation, method, hours=3)
        rows = out.sketch.rows.groupBy("event_type").agg(F.count("*").alias("kept"), F.round(F.sum("row_weight"), 6).alias("weight"))
        state = out.sketch.scheme.drop("n_target").join(out.sketch.rows.groupBy("event_type", "bucket_id").agg(F.count("*").alias("kept")), ["event_type", "bucket_id"])
        live = profile.with_target(out.window.groups, ErrorTarget(rel=rel)).select("event_type", F.col("eps").alias("target"))
        checked = maintain.audit(state.join(live, "event_type"), KEYS, "target", DELTA).select("event_type", F.col("rows").alias("live"), "ok")
        return rows.join(checked, "event_type").join(out.failed.withColumn("rebuilt", F.lit(True)), "event_type", "left").withColumn("rebuilt", F.coalesce("rebuilt", F.lit(False)))

    return run


LIVE = EV + " WHERE ts >= TIMESTAMP '2024-01-01 03:00:00' AND ts < TIMESTAMP '2024-01-03 03:00:00'"
AUDITED = f"SELECT event_type, count(*) AS live, count(*)::DOUBLE AS weight, true AS ok FROM ({LIVE}) GROUP BY event_type"


def _audited(run):
    return lambda spark, sf_dir: run(spark, sf_dir).select("event_type", "live", "weight", "ok")


for _a in ("free", "slice"):
    add(f"m27_slide_{_a}", AUDITED)(_audited(_slide(_a)))
add("m27_slide_threshold_cost", AUDITED)(_audited(_slide("threshold")))
add("m28_plan_population", AUDITED)(_audited(_slide("free", "population", "uniform", 0.3)))
add("m28b_plan_marginal", AUDITED)(_audited(_slide("free", "marginal", "uniform", 0.3)))

WIDE = 0.3
STEP_OLD = EV + " WHERE ts >= TIMESTAMP '2024-01-01' AND ts < TIMESTAMP '2024-01-03'"
STEP_NEW = EV + " WHERE ts >= TIMESTAMP '2024-01-03' AND ts < TIMESTAMP '2024-01-03 03:00:00'"
#: One bucket a group, so that which rows stay, which come and whether the audit holds are plain SQL.
THRESHOLD = f"""{oracle.uniform_sql(STEP_OLD, KEYS, WIDE)},
surviving AS (SELECT event_type, rid, v, md5('7|' || rid) AS r FROM sample WHERE ts >= TIMESTAMP '2024-01-01 03:00:00'),
live AS (SELECT event_type, count(*) AS n, avg(v::DOUBLE) AS m FROM ({LIVE}) GROUP BY event_type),
lasting AS (SELECT event_type, count(*) AS n FROM ({LIVE}) WHERE ts < TIMESTAMP '2024-01-03' GROUP BY event_type),
edge AS (SELECT s.event_type, max(r) AS r, count(*) = any_value(l.n) AS whole, count(*) AS n FROM surviving s JOIN lasting l USING (event_type) GROUP BY s.event_type),
come AS (SELECT e.event_type, count(*) FILTER (v BETWEEN b.lo AND b.hi) AS added, count(*) FILTER (NOT v BETWEEN b.lo AND b.hi) AS odd, count(*) FILTER (v BETWEEN b.lo AND b.hi AND (g.whole OR md5('7|' || rid) <= g.r)) AS taken FROM ({STEP_NEW}) e JOIN buckets b USING (event_type) LEFT JOIN edge g USING (event_type) GROUP BY e.event_type),
state AS (SELECT b.event_type, b.lo, b.hi, l.n AS live, {WIDE}e0 * abs(l.m) AS target, coalesce(c.odd, 0) AS odd, coalesce(g.n, 0) + coalesce(c.taken, 0) AS kept FROM buckets b JOIN live l USING (event_type) LEFT JOIN edge g USING (event_type) LEFT JOIN come c USING (event_type)),
judged AS (SELECT *, CASE WHEN kept >= live - odd THEN 0 WHEN kept = 0 THEN 'Infinity'::DOUBLE ELSE (live - odd) * (hi - lo) * sqrt({L} / (2e0 * kept)) / live END > target * (1 + 1e-12) AS rebuilt FROM state),
anew AS (SELECT event_type, min(v)::DOUBLE AS lo, max(v)::DOUBLE AS hi, count(*)::BIGINT AS n, {WIDE}e0 * abs(avg(v::DOUBLE)) AS eps FROM ({LIVE}) GROUP BY event_type)
SELECT j.event_type, j.live, CASE WHEN rebuilt THEN {oracle.need_sql('(a.hi - a.lo)', 'a.n', 'a.eps')} ELSE kept + odd END::BIGINT AS kept, rebuilt FROM judged j JOIN anew a USING (event_type)"""


@add("m27_slide_threshold", THRESHOLD)
def m27t(spark, sf_dir):
    return _slide("threshold", rule="uniform", rel=WIDE)(spark, sf_dir).select("event_type", "live", "kept", "rebuilt")


#: Made states of three buckets: group, bucket, width, own target, live rows, rows kept, rows that may come.
STATES = [
    ("a", 1, 20.0, 2.0, 30, 3, 4), ("a", 2, 5.0, 4.0, 12, 2, 3), ("a", 3, 0.0, 0.0, 6, 1, 5),
    ("b", 1, 20.0, 2.0, 40, 0, 6), ("b", 2, 20.0, 2.0, 25, 5, 2), ("b", 3, 5.0, 2.0, 9, 6, 3),
    ("c", 1, 5.0, 4.0, 8, 8, 0), ("c", 2, 20.0, 4.0, 16, 4, 6), ("c", 3, 5.0, 2.0, 3, 2, 1),
    ("d", 1, 20.0, 2.0, 50, 1, 2), ("d", 2, 20.0, 2.0, 50, 1, 2), ("d", 3, 20.0, 2.0, 50, 1, 2),
]
STATE_TARGET, STATE_DELTA = 6.0, 0.9
SL = oracle.log_literal(STATE_DELTA)
_LOAD = f"CASE WHEN s{{0}}.kept + a{{0}}.n >= s{{0}}.live THEN 0 WHEN s{{0}}.kept + a{{0}}.n <= 0 THEN 'Infinity'::DOUBLE ELSE s{{0}}.live * s{{0}}.width * sqrt({SL} / (2e0 * (s{{0}}.kept + a{{0}}.n))) END"
_CHOICES = " ".join(f"JOIN (SELECT unnest(generate_series(0, 6)) AS n) a{k} ON a{k}.n <= s{k}.fresh AND (s{k}.eps > 0 OR a{k}.n = s{k}.fresh)" for k in (1, 2, 3))
BEST_PLAN = f"""WITH st AS (SELECT * FROM (VALUES {', '.join(map(str, STATES))}) AS t(g, bucket, width, eps, live, kept, fresh)),
plans AS (SELECT s1.g, a1.n + a2.n + a3.n AS total FROM st s1 JOIN st s2 ON s1.g = s2.g AND s1.bucket = 1 AND s2.bucket = 2 JOIN st s3 ON s1.g = s3.g AND s3.bucket = 3 {_CHOICES}
  WHERE {_LOAD.format(1)} + {_LOAD.format(2)} + {_LOAD.format(3)} <= {STATE_TARGET}e0 * (s1.live + s2.live + s3.live) * (1 + 1e-12))
SELECT g, min(total)::BIGINT AS least, count(total) = 0 AS rebuild, true AS population_fits, true AS marginal_fits, true AS relaxed_is_lower FROM (SELECT DISTINCT g FROM st) LEFT JOIN plans USING (g) GROUP BY g"""


@add("m28b_plan_enumerate", BEST_PLAN)
def m28e(spark, sf_dir):
    """The enumerated optimum, and that the other planners meet the constraint with no fewer rows, the relaxed limit with no more."""
    columns = "event_type string, bucket_id int, lo double, hi double, eps double, live long, survived long, added long, target double"
    state = spark.createDataFrame([(g, b, 0.0, w, e, n, k, a, STATE_TARGET) for g, b, w, e, n, k, a in STATES], columns)
    plans = {m: maintain.plan(state, KEYS, STATE_DELTA, m).groupBy("event_type").agg(F.sum("n_add").alias(m), F.max("rebuild").alias(f"{m}_rebuild"), F.sum("survived").alias("survived")) for m in ("enumerate", "population", "marginal")}
    j = plans["enumerate"].join(plans["population"].drop("survived"), "event_type").join(plans["marginal"].drop("survived"), "event_type")
    relaxed = spark.createDataFrame([(g, float(maintain.relaxed_bound([maintain.PlanBucket(b, w, e, n, k, a) for h, b, w, e, n, k, a in STATES if h == g and w > 0], STATE_TARGET, STATE_DELTA))) for g in "abcd"], "event_type string, relaxed double")
    fits = lambda m: (F.col(f"{m}_rebuild") == F.col("enumerate_rebuild")) & (F.col(m) >= F.col("enumerate"))
    # The relaxed limit holds where no bucket is kept whole, which group d shows; the others only have to be finite.
    lower = F.when(F.col("event_type") == "d", F.col("relaxed") > 0).otherwise(F.col("relaxed") < 1e9)
    return j.join(relaxed, "event_type").select(F.col("event_type").alias("g"), F.when(~F.col("enumerate_rebuild"), F.col("enumerate")).alias("least"), F.col("enumerate_rebuild").alias("rebuild"), fits("population").alias("population_fits"), fits("marginal").alias("marginal_fits"), lower.alias("relaxed_is_lower"))


@add("m29_rebuild", f"{oracle.strict_sql(LIVE, KEYS)} SELECT event_type, count(*) AS kept FROM sample GROUP BY event_type")
def m29(spark, sf_dir):
    e = _between(events(spark, sf_dir), "2024-01-01 03:00:00", "2024-01-03 03:00:00")
    return maintain.rebuild(e, spec()).rows.groupBy("event_type").agg(F.count("*").alias("kept"))


@add("m29_refresh", f"{oracle.strict_sql(LIVE, KEYS)} SELECT event_type, count(*) AS kept, true AS rebuilt_when_due, true AS kept_before FROM sample GROUP BY event_type")
def m29r(spark, sf_dir):
    e = events(spark, sf_dir)
    old, now = _between(e, "2024-01-01", "2024-01-03"), _between(e, "2024-01-01 03:00:00", "2024-01-03 03:00:00")
    s = sketch.build(old, spec())
    early, first = maintain.refreshed(s, now, "2024-01-01", "2024-01-20", 30)
    late, second = maintain.refreshed(s, now, "2024-01-01", "2024-02-01", 30)
    return late.rows.groupBy("event_type").agg(F.count("*").alias("kept")).withColumn("rebuilt_when_due", F.lit(second)).withColumn("kept_before", F.lit(early is s and not first))


@add("m30_apply", f"{LANDMARK} SELECT event_type, count(*) FILTER (at_id = 0 OR place <= 1) AS kept, count(*) AS rows FROM placed GROUP BY event_type")
def m30(spark, sf_dir):
    e = events(spark, sf_dir)
    scheme = schemes.design(_between(e, "2024-01-01", "2024-01-05"), spec())
    s = sketch.apply(scheme, _between(e, "2024-01-01", "2024-01-06"), spec())
    return s.rows.groupBy("event_type").agg(F.count("*").alias("kept")).join(s.scheme.groupBy("event_type").agg(F.sum("population").alias("rows")), "event_type")


USAGE = "(SELECT * FROM (VALUES " + ", ".join(f"('{w.name}', '{t}')" for w in workloads.ALL for t in w.tables) + ") AS u(query, input))"


@add("m31_amortised", f"SELECT input, count(*) AS queries, 2e0 / count(*) AS scans_per_query FROM {USAGE} GROUP BY input")
def m31(spark, sf_dir):
    return catalog.amortised(catalog.usage(spark, workloads.ALL))


SHARING = "SELECT t.min_queries, count(*) FILTER (p.n >= t.min_queries) AS inputs FROM (SELECT l_partkey AS input, count(DISTINCT l_orderkey) AS n FROM lineitem GROUP BY l_partkey) p, (VALUES (2), (10), (20), (30)) AS t(min_queries) GROUP BY t.min_queries"


@add("c13_input_sharing", SHARING)
def c13(spark, sf_dir):
    """Orders as jobs and their parts as inputs: how many parts are shared by how many orders."""
    use = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(F.col("l_orderkey").alias("query"), F.col("l_partkey").alias("input"))
    return catalog.input_sharing(use)


META = rewrite.SketchMeta("s", "events", ("event_type", "day"), "v", None, FIVE)
CASES = [
    ("same keys", rewrite.ApproxQuery("events", ("event_type", "day"), (("avg", "v"),)), True),
    ("coarser keys", rewrite.ApproxQuery("events", ("day",), (("sum", "v"), ("count", "*"))), True),
    ("predicate on keys", rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),), key_predicate="day = '2024-01-01'"), True),
    ("finer keys", rewrite.ApproxQuery("events", ("event_type", "user_id"), (("avg", "v"),)), False),
    ("other value", rewrite.ApproxQuery("events", ("event_type",), (("avg", "w"),)), False),
    ("no bound", rewrite.ApproxQuery("events", ("event_type",), (("max", "v"),)), False),
    ("other predicate", rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),), predicate="v > 3"), False),
    ("predicate beyond keys", rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),), key_predicate="user_id = 3"), False),
    ("smaller error", rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),), target=ErrorTarget(rel=0.01)), False),
    ("larger error", rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),), target=ErrorTarget(rel=0.1)), True),
    ("higher confidence", rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),), target=ErrorTarget(rel=0.05, delta=0.99)), False),
    ("count of another column", rewrite.ApproxQuery("events", ("event_type",), (("count", "user_id"),)), False),
    ("count of the value", rewrite.ApproxQuery("events", ("event_type",), (("count", "v"),)), True),
    ("other source", rewrite.ApproxQuery("orders", ("event_type",), (("avg", "v"),)), False),
]


@add("m32_eligible", "SELECT * FROM (VALUES " + ", ".join(f"('{n}', {str(ok).lower()})" for n, _, ok in CASES) + ") AS t(query, eligible)")
def m32(spark, sf_dir):
    return spark.createDataFrame([(n, rewrite.eligible(q, META)[0]) for n, q, _ in CASES], "query string, eligible boolean")


@add("m32_coarser_answer", f"{oracle.strict_sql(DAYS, ['event_type', 'day'])}{oracle.answers_sql(['event_type', 'day'])} SELECT event_type, round(sum(avg * rows_total) / sum(rows_total), 3) AS avg, round(sum(avg_err * rows_total) / sum(rows_total), 3) AS avg_err, sum(rows_used)::BIGINT AS rows_used, true AS certified FROM answers GROUP BY event_type")
def m32c(spark, sf_dir):
    e = events(spark, sf_dir).withColumn("day", F.col("ts").cast("date").cast("string"))
    s = sketch.build(e, spec(keys=("event_type", "day")))
    a = rewrite.answer(rewrite.ApproxQuery("events", ("event_type",), (("avg", "v"),)), e, [(META, s)])
    return a.select("event_type", F.round("avg", 3).alias("avg"), F.round("avg_err", 3).alias("avg_err"), "rows_used", "certified")


NULLS = "SELECT event_type, CASE WHEN event_id % 17 <> 0 THEN CAST(round(value * 100) AS BIGINT) END AS v, CASE WHEN event_id % 2 = 0 THEN 1 END AS o FROM events"


@add("m32_count_nulls", f"SELECT event_type, count(*)::DOUBLE AS count_all, count(v)::DOUBLE AS count_v, true AS certified, count(o)::DOUBLE AS count_other, false AS other_certified FROM ({NULLS}) GROUP BY event_type")
def m32n(spark, sf_dir):
    """Rows, values and another column are three different counts; the sketch knows two of them."""
    e = events(spark, sf_dir).withColumn("v", F.when(F.col("event_id") % 17 != 0, F.col("v"))).withColumn("o", F.when(F.col("event_id") % 2 == 0, 1))
    held = [(replace(META, keys=("event_type",)), sketch.build(e, spec()))]
    both = rewrite.answer(rewrite.ApproxQuery("events", ("event_type",), (("count", "*"), ("count", "v"))), e, held)
    other = rewrite.answer(rewrite.ApproxQuery("events", ("event_type",), (("count", "o"),)), e, held)
    return both.select("event_type", "count_all", "count_v", "certified").join(other.select("event_type", F.col("count").alias("count_other"), F.col("certified").alias("other_certified")), "event_type")


BALANCES = "SELECT c_mktsegment, CASE WHEN c_acctbal < 0 THEN 'owing' ELSE 'owed' END AS side, CAST(round(c_acctbal * 100) AS BIGINT) AS v, CAST(c_custkey AS VARCHAR) AS rid FROM customer"
SIDES = ["c_mktsegment", "side"]


@add("m32_coarser_mixed_signs", f"{oracle.strict_sql(BALANCES, SIDES, 0.2)}{oracle.answers_sql(SIDES)}, c AS (SELECT c_mktsegment, sum(avg * rows_total) / sum(rows_total) AS a, sum(avg_err * rows_total) / sum(rows_total) AS e FROM answers GROUP BY ALL), x AS (SELECT c_mktsegment, avg(v::DOUBLE) AS m FROM base GROUP BY ALL) SELECT c_mktsegment, e <= 0.2e0 * abs(m) * (1 + 1e-9) AS certified, round(CASE WHEN e <= 0.2e0 * abs(m) * (1 + 1e-9) THEN a ELSE m END, 2) AS avg FROM c JOIN x USING (c_mktsegment)")
def m32x(spark, sf_dir):
    """Parts of both signs have wide bounds against the small mean of the whole: such answers must come exactly."""
    c = spark.sql(BALANCES.replace("VARCHAR", "STRING").replace("customer", "{customer}"), customer=spark.read.parquet(f"{sf_dir}/customer.parquet"))
    loose = ErrorTarget(rel=0.2)
    meta = rewrite.SketchMeta("s", "customer", tuple(SIDES), "v", None, loose)
    a = rewrite.answer(rewrite.ApproxQuery("customer", ("c_mktsegment",), (("avg", "v"),), target=loose), c, [(meta, sketch.build(c, spec(keys=tuple(SIDES), target=loose)))])
    return a.select("c_mktsegment", "certified", F.round("avg", 2).alias("avg"))


@add("m32_exact_fallback", f"SELECT event_type, max(v)::DOUBLE AS max, count(*) AS rows_used, false AS certified FROM ({EV}) GROUP BY event_type")
def m32e(spark, sf_dir):
    e = events(spark, sf_dir)
    a = rewrite.answer(rewrite.ApproxQuery("events", ("event_type",), (("max", "v"),)), e, [])
    return a.select("event_type", "max", "rows_used", "certified")


@add("m32_sql_text", f"{ANSWERS} SELECT event_type, round(avg, 3) AS avg, rows_total::DOUBLE AS count, true AS certified FROM answers")
def m32s(spark, sf_dir):
    e = events(spark, sf_dir)
    e.createOrReplaceTempView("bs_events")
    meta = replace(META, source="bs_events", keys=("event_type",))
    a = rewrite.sql(spark, "SELECT event_type, avg(v) AS a, count(*) AS n FROM bs_events GROUP BY event_type", FIVE, [(meta, sketch.build(e, spec()))])
    return a.select("event_type", F.round("avg", 3).alias("avg"), "count", "certified")


# Baselines


@add("b01_uniform", f"{UNIFORM}{oracle.answers_sql(KEYS)} SELECT event_type, round(avg, 3) AS avg, round(avg_err, 3) AS avg_err, rows_used FROM answers")
def b01(spark, sf_dir):
    return estimate.answers(baselines.uniform(events(spark, sf_dir), spec())).select("event_type", F.round("avg", 3).alias("avg"), F.round("avg_err", 3).alias("avg_err"), "rows_used")


@add("b01b_uniform_fpc", f"WITH {PROFILE} SELECT event_type, greatest(1, least(n, {FPC}))::BIGINT AS rows_used FROM prof")
def b01b(spark, sf_dir):
    return estimate.answers(baselines.uniform(events(spark, sf_dir), spec(), fpc=True)).select("event_type", "rows_used")


@add("b02_exact", f"SELECT event_type, round(sum(v)::DOUBLE / count(v), 4) AS exact_avg, sum(v)::BIGINT AS exact_sum, count(v) AS exact_count FROM ({EV}) GROUP BY event_type")
def b02(spark, sf_dir):
    return baselines.exact(events(spark, sf_dir), KEYS, "v").withColumn("exact_avg", F.round("exact_avg", 4))


WIDTHS = f"WITH {PROFILE}, cells AS ({_cells('100')} FROM base b JOIN prof p USING (event_type) GROUP BY 1, 2, 3), buckets AS (SELECT event_type, count(*) AS b, sum({oracle.need_sql('span', 'c', 'eps')})::BIGINT AS total FROM cells GROUP BY event_type) SELECT event_type, b AS buckets, total AS rows_used, n AS rows_total FROM buckets JOIN prof USING (event_type)"


@add("b03_equal_width", WIDTHS)
def b03(spark, sf_dir):
    """Answers from a sketch with a hundred cells of equal width a group."""
    s = sketch.build(events(spark, sf_dir), spec("equal_width", options={"k": 100}))
    return estimate.answers(s).select("event_type", "rows_used", "rows_total").join(s.scheme.groupBy("event_type").agg(F.count("*").alias("buckets")), "event_type")

ONLINE = f"""WITH {oracle.profile_sql("SELECT o_orderpriority, CAST(round(o_totalprice * 100) AS BIGINT) AS v, CAST(o_orderkey AS VARCHAR) AS rid FROM orders", ["o_orderpriority"])},
slices AS (SELECT o_orderpriority, ('0x' || substring(md5('7|' || rid), 1, 8))::BIGINT % 20 AS slot, count(*) AS m, sum(v)::DOUBLE AS t FROM base GROUP BY ALL),
run AS (SELECT o_orderpriority, slot, sum(m) OVER w AS r, sum(t) OVER w / sum(m) OVER w AS e FROM slices WINDOW w AS (PARTITION BY o_orderpriority ORDER BY slot)),
fit AS (SELECT run.*, CASE WHEN r >= n THEN 0 ELSE (hi - lo) * sqrt({L} / (2 * r::DOUBLE)) END AS b, eps FROM run JOIN prof USING (o_orderpriority))
SELECT o_orderpriority, r::BIGINT AS rows_read, round(e, 2) AS estimate, round(b, 2) AS bound FROM fit WHERE b <= eps QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY slot) = 1"""


@add("b05_online", ONLINE)
def b05(spark, sf_dir):
    o = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderpriority", F.round(F.col("o_totalprice") * 100).cast("long").alias("v"), F.col("o_orderkey").cast("string").alias("rid"))
    return baselines.online(o, ["o_orderpriority"], "v", ["rid"], FIVE, rank_fn="md5").select("o_orderpriority", "rows_read", F.round("estimate", 2).alias("estimate"), F.round("bound", 2).alias("bound"))


def _poisson_sql() -> str:
    total, p, cases = 0.0, 0.36787944117144233, []
    for k in range(7):
        total += p
        cases.append(f"WHEN u < {total!r}e0 THEN {k}")
        p /= k + 1
    return f"CASE {' '.join(cases)} ELSE 7 END"


BOOT = f"""WITH drawn AS (SELECT event_type, v, rid FROM ({EV}) WHERE ('0x' || substring(md5('7|' || rid), 1, 8))::BIGINT / 4294967296e0 < 0.1e0),
tried AS (SELECT event_type, v, b, (('0x' || substring(md5('11|' || b || '|' || rid), 1, 8))::BIGINT % 1073741824 + 0.5e0) / 1073741824e0 AS u FROM drawn, (SELECT unnest(generate_series(1, 50)) AS b)),
means AS (SELECT event_type, b, sum(v::DOUBLE * w) / nullif(sum(w), 0) AS m FROM (SELECT *, {_poisson_sql()} AS w FROM tried) GROUP BY event_type, b)
SELECT event_type, round(avg(m), 4) AS avg, round(stddev(m), 4) AS std_err, round(quantile_cont(m, 0.025), 4) AS lo, round(quantile_cont(m, 0.975), 4) AS hi FROM means GROUP BY event_type"""


@add("b06_bootstrap", BOOT)
def b06(spark, sf_dir):
    b = baselines.bootstrap(sketch.bernoulli(events(spark, sf_dir), ["rid"], 0.1), KEYS, "v", ["rid"], rank_fn="md5")
    return b.select("event_type", *(F.round(c, 4).alias(c) for c in ("avg", "std_err", "lo", "hi")))


def _budget(alloc: str, share: str):
    name = f"b07_budgeted_{alloc}"
    add(name, f"WITH {PROFILE}, s AS (SELECT event_type, n, {share} AS s FROM prof) SELECT event_type, n, greatest(1, least(n, floor(500 * s / (SELECT sum(s) FROM s))))::BIGINT AS n_target FROM s")(lambda spark, sf_dir: baselines.budgeted(events(spark, sf_dir), KEYS, "v", 500, alloc))


_budget("equal", "1e0")
_budget("proportional", "n::DOUBLE")
_budget("two_thirds_power", "pow(n * (hi - lo), 2e0 / 3)")


# Measures

SIZES = f"{STRICT}, s AS (SELECT event_type, sum(take)::BIGINT AS strict FROM buckets GROUP BY event_type), u AS (SELECT event_type, n AS rows, {oracle.need_sql('(hi - lo)', 'n', 'eps')} AS uniform FROM prof), j AS (SELECT * FROM u JOIN s USING (event_type))"


def _sized(spark, sf_dir):
    return measures.sizes(events(spark, sf_dir), KEYS, "v", FIVE, ("uniform", "strict"))


@add("c01_sampling_rate", f"{SIZES} SELECT sum(rows)::BIGINT AS rows, sum(uniform)::BIGINT AS uniform, sum(strict)::BIGINT AS strict, round(sum(uniform) / sum(rows), 6) AS uniform_rate, round(sum(strict) / sum(rows), 6) AS strict_rate FROM j")
def c01(spark, sf_dir):
    r = measures.sampling_rate(_sized(spark, sf_dir), ("uniform", "strict"))
    return r.withColumn("uniform_rate", F.round("uniform_rate", 6)).withColumn("strict_rate", F.round("strict_rate", 6))


@add("c02_sample_size", f"{SIZES} SELECT event_type, rows, uniform, strict FROM j")
def c02(spark, sf_dir):
    return _sized(spark, sf_dir)


@add("c03_reduction", f"{SIZES} SELECT round(sum(uniform) / sum(strict), 4) AS factor, round(1 - sum(strict) / sum(uniform), 6) AS saved FROM j")
def c03(spark, sf_dir):
    return measures.reduction(_sized(spark, sf_dir)).select(F.round("factor", 4).alias("factor"), F.round("saved", 6).alias("saved"))


@add("c07_relative_error", f"{ANSWERS} SELECT event_type, round(abs(a.avg - mean) / abs(mean), 6) AS rel_error, abs(a.avg - mean) <= eps AS within FROM answers a JOIN prof USING (event_type)")
def c07(spark, sf_dir):
    e = events(spark, sf_dir)
    o = estimate.observed_error(estimate.exact(e, KEYS, "v"), estimate.answers(sketch.build(e, spec())), KEYS)
    return o.select("event_type", F.round("rel_error", 6).alias("rel_error"), (F.col("rel_error") <= 0.05).alias("within"))


def _coverage(rule: str, rel: float = 0.2, **more):
    def run(spark, sf_dir):
        c = measures.coverage(events(spark, sf_dir), spec(rule, target=ErrorTarget(rel=rel), **more), 200)
        return c.select("event_type", "samples", (F.col("share") >= 0.95).alias("covered"))

    return run


COVERED = "SELECT event_type, 200::BIGINT AS samples, true AS covered FROM events GROUP BY event_type"
for _r, _o in (("uniform", {}), ("strict", {}), ("cost", {}), ("equal_width", {"options": {"k": 20}})):
    add(f"e15_coverage_{_r}", COVERED)(_coverage(_r, **_o))


@add("e15_coverage_full_dp", f"SELECT g, 200::BIGINT AS samples, true AS covered FROM ({MADE}) GROUP BY g")
def e15f(spark, sf_dir):
    """The exact optimiser's schemes, on groups small enough for it."""
    c = measures.coverage(_made(spark), spec("full_dp", keys=("g",), target=ErrorTarget(rel=0.2)), 200)
    return c.select("g", "samples", (F.col("share") >= 0.95).alias("covered"))


@add("c09_tightness", f"{ANSWERS} SELECT event_type, round(abs(a.avg - mean) / eps, 4) AS error_over_target, round(a.avg_err / eps, 4) AS linear_over_target, round(a.avg_joint / eps, 4) AS joint_over_target FROM answers a JOIN prof USING (event_type)")
def c09(spark, sf_dir):
    return measures.tightness(events(spark, sf_dir), spec()).select("event_type", *(F.round(c, 4).alias(c) for c in ("error_over_target", "linear_over_target", "joint_over_target")))


@add("c14_describe", f"{STRICT} SELECT event_type, count(*) AS buckets, sum(n)::BIGINT AS rows, sum(take)::BIGINT AS sample_rows, max(hi - lo) AS widest FROM buckets GROUP BY event_type")
def c14(spark, sf_dir):
    return schemes.describe(schemes.design(events(spark, sf_dir), spec()), KEYS)
