"""Experiments over time: sliding windows through one week, a landmark window through a month, growing volumes, and measured costs.

The four error bounds and two groupings of the sliding experiments are keys of one sketch, so one run serves all panels; it
is kept for the session, since maintained sizes, ratios and rebuilds are views of the same steps.
"""

from __future__ import annotations

import datetime

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import estimate, maintain, measures, partition, profile, replay, sketch
from ..spec import ErrorTarget, SketchSpec
from ..storage import cut, scratch
from ..workloads import BY_NAME
from . import oracle
from .methods import EV, KEYS, _between, events, spec

QUERIES, ORACLES = {}, {}
DELTA = 0.95
BOUNDS = ("0.05", "0.1", "0.15", "0.2")
PANEL = ["split", "rel", "g"]
WEEK = 168
K5 = "CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT) % 5"
START = datetime.datetime(2024, 1, 1)


def add(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return register


def hour(h: int) -> str:
    return str(START + datetime.timedelta(hours=h))


def panel(spark: SparkSession, sf_dir: str, bounds: tuple[str, ...]) -> DataFrame:
    """The week's events once for each grouping and error bound."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    e = e.select("ts", "event_type", F.expr(K5).cast("string").alias("k5"), F.round(F.col("value") * 100).cast("long").alias("v"), F.col("event_id").cast("string").alias("rid"))
    each = F.array(*(F.struct(F.lit(by).alias("split"), F.lit(rel).alias("rel"), F.col(by).alias("g")) for by in ("event_type", "k5") for rel in bounds))
    rows = _between(e, hour(0), hour(WEEK)).select(F.inline(each), "ts", "v", "rid")
    return rows.select(*PANEL, "ts", "v", "rid")


_RUNS: dict[tuple, DataFrame] = {}


def sliding_run(spark: SparkSession, sf_dir: str, window: int, step: int, bounds: tuple[str, ...] = BOUNDS) -> DataFrame:
    """split, rel, step, live, kept, rebuilt_groups, within, rebuilt_size: every step of the week, maintained and built anew.

    Groups that fit a task go through all their steps there, in one job; larger ones step by step over the whole cluster.
    """
    key = (spark.sparkContext.applicationId, sf_dir, window, step, bounds)
    if key in _RUNS:
        return _RUNS[key]
    e = panel(spark, sf_dir, bounds)
    request = SketchSpec(PANEL, "v", ("rid",), ErrorTarget(by="rel"), rule="cost", rank_fn="md5")
    last = (WEEK - window) // step
    large = [r[:2] for r in panel(spark, sf_dir, bounds[:1]).groupBy("split", "g").count().filter(F.col("count") > replay.MOST_ROWS).collect()]
    is_large = F.lit(False)
    for split, g in large:
        is_large |= (F.col("split") == split) & F.col("g").eqNullSafe(g)
    steps = replay.sliding(e.filter(~is_large) if large else e, request, "ts", hour(0), window, step, last)
    steps = steps.groupBy("split", "rel", "step").agg(F.sum("live").alias("live"), F.sum("kept").alias("kept"), F.count_if("rebuilt").alias("rebuilt_groups"), F.every("within").alias("within"), F.sum("rebuilt_size").alias("rebuilt_size"))
    if large:
        both = steps.unionByName(stepwise(e.filter(is_large), request, window, step))
        steps = both.groupBy("split", "rel", "step").agg(*(F.sum(c).alias(c) for c in ("live", "kept", "rebuilt_groups")), F.every("within").alias("within"), F.sum("rebuilt_size").alias("rebuilt_size"))
    _RUNS[key] = cut(steps.withColumn("ratio", F.round(F.col("kept") / F.col("rebuilt_size"), 4)))
    return _RUNS[key]


def stepwise(rows: DataFrame, request: SketchSpec, window: int, step: int) -> DataFrame:
    """The steps of ``sliding_run`` for groups of any size, by ``maintain.advance``.

    The loop over steps is on the driver; each step reads the sketch, its counters and the new slice. Sizes built anew come from one
    scan over all windows at the end.
    """
    e = cut(rows)
    held = maintain.open_window(_between(e, hour(0), hour(window)), request, "ts", step)
    out = []
    for k, at in enumerate(range(step, WEEK - window + 1, step), 1):
        moved = maintain.advance(held, _between(e, hour(at + window - step), hour(at + window)), hour(at), _between(e, hour(at), hour(at + window)))
        held = moved.window
        targets = profile.with_target(held.groups, request.target).select(*PANEL, F.col("eps").alias("target"))
        state = held.sketch.scheme.withColumn("kept", F.col("n_target")).join(targets, PANEL)
        checked = maintain.audit(state, PANEL, "target", DELTA).join(moved.failed.withColumn("failed", F.lit(1)), PANEL, "left")
        found = checked.groupBy("split", "rel").agg(F.sum("rows").alias("live"), F.sum("kept").alias("kept"), F.count("failed").alias("rebuilt_groups"), F.every("ok").alias("within"))
        out += [(r["split"], r["rel"], k, r["live"], r["kept"], r["rebuilt_groups"], r["within"]) for r in found.collect()]  # one row a panel
    steps = e.sparkSession.createDataFrame(out, "split string, rel string, step int, live long, kept long, rebuilt_groups long, within boolean")
    first = F.unix_timestamp(F.col("ts").cast("timestamp")) - int(START.replace(tzinfo=datetime.timezone.utc).timestamp())
    last = (WEEK - window) // step
    low, high = F.greatest(F.floor(first / 3600 / step) - window // step + 1, F.lit(1)), F.least(F.floor(first / 3600 / step), F.lit(last))
    windows = e.withColumn("step", F.explode(F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<bigint>")))).withColumn("step", F.col("step").cast("int"))
    anew = measures.sizes(windows, [*PANEL, "step"], "v", ErrorTarget(by="rel"), ("cost",)).groupBy("split", "rel", "step").agg(F.sum("cost").alias("rebuilt_size"))
    return steps.join(anew, ["split", "rel", "step"])


def _steps_sql(window: int, step: int, bounds: tuple[str, ...], extra: str = "") -> str:
    """What SQL knows of each step: live rows, the size built anew, and that the audit holds."""
    rows = f"SELECT event_type, regexp_extract(props, '\"k\": *([0-9]+)', 1)::BIGINT % 5 AS k5, ts, CAST(round(value * 100) AS BIGINT) AS v, CAST(event_id AS VARCHAR) AS rid FROM events"
    base = f"SELECT 'event_type' AS split, event_type AS g, step, v, rid FROM ({rows}), steps WHERE ts >= a AND ts < b UNION ALL SELECT 'k5' AS split, k5::VARCHAR AS g, step, v, rid FROM ({rows}), steps WHERE ts >= a AND ts < b"
    parts = []
    for rel in bounds:
        made = oracle.cost_sql(base, ["split", "g", "step"], float(rel)).replace("WITH ", f"WITH steps AS (SELECT k::INTEGER AS step, TIMESTAMP '2024-01-01' + INTERVAL (k * {step}) HOUR AS a, TIMESTAMP '2024-01-01' + INTERVAL (k * {step} + {window}) HOUR AS b FROM (SELECT unnest(generate_series(1, {(WEEK - window) // step})) AS k)), ", 1)
        parts.append(f"SELECT * FROM ({made} SELECT p.split, '{rel}' AS rel, p.step, sum(p.n)::BIGINT AS live, sum(c.total)::BIGINT AS rebuilt_size, true AS within FROM prof p JOIN costs c USING (split, g, step) GROUP BY p.split, p.step)")
    return " UNION ALL ".join(parts)


_AUDITED = ("split", "rel", "step", "live", "rebuilt_size", "within")


@add("e11_sliding_audit", _steps_sql(48, 3, BOUNDS))
def e11a(spark, sf_dir):
    """Forty steps of three hours, window of two days: live rows, sizes built anew and audits."""
    return sliding_run(spark, sf_dir, 48, 3).select(*_AUDITED)


for _rel in BOUNDS:
    add(f"e11_sliding_{round(float(_rel) * 100):02d}")(lambda spark, sf_dir, rel=_rel: sliding_run(spark, sf_dir, 48, 3).filter(F.col("rel") == rel))
for _days in (2, 3, 4):
    add(f"e12_sliding_{_days}d")(lambda spark, sf_dir, days=_days: sliding_run(spark, sf_dir, 24 * days, 12, ("0.15",)))
    add(f"e12_sliding_{_days}d_audit", _steps_sql(24 * _days, 12, ("0.15",)))(lambda spark, sf_dir, days=_days: sliding_run(spark, sf_dir, 24 * days, 12, ("0.15",)).select(*_AUDITED))


@add("c10_maintained_over_rebuilt", f"SELECT split, rel, count(*) AS steps, true AS at_most_half_more FROM ({_steps_sql(48, 3, BOUNDS)}) GROUP BY split, rel")
def c10(spark, sf_dir):
    """Whether the maintained sample is at most half as large again as one built anew, over all steps together."""
    r = sliding_run(spark, sf_dir, 48, 3).groupBy("split", "rel").agg(F.count("*").alias("steps"), (F.sum("kept") <= 1.5 * F.sum("rebuilt_size")).alias("at_most_half_more"))
    return r


@add("c10_ratios")
def c10r(spark, sf_dir):
    return sliding_run(spark, sf_dir, 48, 3).groupBy("split", "rel").agg(F.max("ratio").alias("worst"), F.avg("ratio").alias("mean"))


@add("c11_rebuild_count")
def c11(spark, sf_dir):
    """Steps with a rebuild, and rebuilt groups, of all steps; a rebuild touches the failing groups only."""
    return sliding_run(spark, sf_dir, 48, 3).groupBy("split", "rel").agg(F.count("*").alias("steps"), F.count_if(F.col("rebuilt_groups") > 0).alias("steps_with_rebuild"), F.sum("rebuilt_groups").alias("rebuilt_groups"))


@add("b04_rebuild_each_step", f"SELECT split, rel, step, live, rebuilt_size FROM ({_steps_sql(48, 12, BOUNDS)})")
def b04(spark, sf_dir):
    """The comparator: every window of the week built from scratch."""
    e = panel(spark, sf_dir, BOUNDS)
    out = None
    for k in range(1, (WEEK - 48) // 12 + 1):
        s = measures.sizes(_between(e, hour(12 * k), hour(12 * k + 48)), PANEL, "v", ErrorTarget(by="rel"), ("cost",)).withColumn("step", F.lit(k))
        out = s if out is None else out.unionByName(s)
    return out.groupBy("split", "rel", "step").agg(F.sum("rows").alias("live"), F.sum("cost").alias("rebuilt_size"))


# Landmark window: two days, then a day at a time

FIRST, LAST = 3, 31
_OF_DAYS = f"SELECT d.day, e.* FROM ({EV}) e JOIN (SELECT unnest(generate_series({FIRST}, {LAST - 1})) AS day) d ON e.ts < TIMESTAMP '2024-01-01' + INTERVAL (d.day) DAY"
_OUT = f"""WITH b AS (SELECT * FROM ({oracle.strict_sql(EV + " WHERE ts < TIMESTAMP '2024-01-03'", KEYS)} SELECT event_type, lo, hi FROM buckets)),
o AS (SELECT d.event_type, d.day, count(*) AS odd FROM ({_OF_DAYS}) d WHERE d.ts >= TIMESTAMP '2024-01-03' AND NOT EXISTS (SELECT 1 FROM b WHERE b.event_type = d.event_type AND d.v BETWEEN b.lo AND b.hi) GROUP BY ALL),
r AS (SELECT * FROM ({oracle.strict_sql(_OF_DAYS, ['event_type', 'day'])} SELECT event_type, day, sum(take)::BIGINT AS anew, sum(n)::BIGINT AS rows FROM buckets GROUP BY ALL))
SELECT event_type, day::INTEGER AS day, rows, (SELECT count(*) FROM b WHERE b.event_type = r.event_type) + coalesce(odd, 0) AS kept, anew FROM r LEFT JOIN o USING (event_type, day)"""


@add("e13_landmark", _OUT)
def e13(spark, sf_dir):
    """Daily appends over the month: rows, maintained sample, and the sample of a sketch built anew each day."""
    e = events(spark, sf_dir)
    day = lambda d: hour(24 * (d - 1))
    held = sketch.build(_between(e, day(1), day(FIRST)), spec())
    out = []
    for d in range(FIRST, LAST):
        new = _between(e, day(d), day(d + 1))
        held = maintain.append(held, new, new)
        held = sketch.Sketch(cut(held.rows), held.scheme, held.spec, held.groups)
        out.append(held.rows.groupBy("event_type").agg(F.count("*").alias("kept")).withColumn("day", F.lit(d)))
    kept = out[0]
    for k in out[1:]:
        kept = kept.unionByName(k)
    ends = F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")) + 1
    days = e.withColumn("day", F.explode(F.sequence(F.greatest(ends, F.lit(FIRST)), F.lit(LAST - 1))))
    anew = measures.sizes(days, ["event_type", "day"], "v", ErrorTarget(rel=0.05), ("strict",)).withColumnRenamed("strict", "anew")
    return kept.join(anew, ["event_type", "day"]).select("event_type", "day", "rows", "kept", "anew")


# Volumes: the first quarter, half and whole of the month

PARTS = {"q01": "events", "q09": "events"}
DAYS = (7, 15, 30)


def _volume_sql(name: str) -> str:
    w = BY_NAME[name]
    parts = []
    for d in DAYS:
        base = w.sql + f" WHERE ts < TIMESTAMP '2024-01-01' + INTERVAL {d} DAY"
        parts.append(f"SELECT * FROM ({oracle.strict_sql(base, w.keys)} SELECT {d} AS days, (SELECT sum(n) FROM prof)::BIGINT AS rows, (SELECT sum({oracle.need_sql('(hi - lo)', 'n', 'eps')}) FROM prof)::BIGINT AS uniform, (SELECT sum(take) FROM buckets)::BIGINT AS strict)")
    return " UNION ALL ".join(parts)


def _part(spark, sf_dir, name: str, days: int) -> DataFrame:
    from dataclasses import replace

    w = BY_NAME[name]
    return replace(w, select=w.select + f" WHERE ts < TIMESTAMP_NTZ '{hour(24 * days)}'").rows(spark, sf_dir)


def _volume(name: str):
    def run(spark, sf_dir):
        out = None
        for d in DAYS:
            s = measures.sizes(_part(spark, sf_dir, name, d), BY_NAME[name].keys, "v", ErrorTarget(rel=0.05), ("uniform", "strict"))
            s = s.agg(*(F.sum(c).alias(c) for c in ("rows", "uniform", "strict"))).withColumn("days", F.lit(d))
            out = s if out is None else out.unionByName(s)
        return out

    return run


for _n in PARTS:
    add(f"e07_volume_{_n}", _volume_sql(_n))(_volume(_n))


# Measured costs; values differ from run to run, so there is no oracle


def measured(spark: SparkSession, rows: DataFrame, keys, rel: float = 0.05) -> dict:
    """Machine and wall time of answering from a stored uniform and a stored stratified sample, with the time that needs no rows."""
    out = {}
    for rule in ("uniform", "strict"):
        folder = f"{scratch(spark)}/measured-{rule}-{abs(hash((tuple(keys), rel, datetime.datetime.now())))}"
        sketch.save(sketch.build(rows, SketchSpec(keys, "v", ("rid",), ErrorTarget(rel=rel), rule=rule)), folder)
        kept = spark.read.parquet(f"{folder}/rows")
        best = min((measures.timed(spark, lambda: estimate.weighted(kept, keys, "v")) for _ in range(3)), key=lambda x: x["wall_s"])  # noqa: B023
        none = measures.startup_share(spark, lambda df: estimate.weighted(df, keys, "v"), kept)
        out |= {f"{rule}_machine_s": best["machine_s"], f"{rule}_wall_s": best["wall_s"], f"{rule}_startup_s": none["startup_s"], f"{rule}_startup_share": none["startup_share"]}
    out["response_ratio"] = out["strict_wall_s"] / out["uniform_wall_s"]
    out["machine_ratio"] = out["strict_machine_s"] / max(out["uniform_machine_s"], 1e-3)
    return out


def _table(spark, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(r.values()) for r in rows], list(rows[0]))


@add("e08_machine_time_by_volume")
def e08(spark, sf_dir):
    """Machine time, response ratio and start-up share over growing volumes."""
    return _table(spark, [{"days": d, **measured(spark, _part(spark, sf_dir, "q01", d), list(BY_NAME["q01"].keys))} for d in DAYS])


@add("e10_machine_time_by_bound")
def e10(spark, sf_dir):
    rows = BY_NAME["q06"].rows(spark, sf_dir)
    return _table(spark, [{"rel": rel, **measured(spark, rows, list(BY_NAME["q06"].keys), rel)} for rel in (0.02, 0.05, 0.1, 0.2)])


@add("c12_build_cost")
def c12(spark, sf_dir):
    """What a sketch costs to build, in seconds and bytes, and per query that it has answered."""
    from ..plans import catalog, rewrite

    c = catalog.Catalog(spark, f"{scratch(spark)}/catalogue-{abs(hash(datetime.datetime.now()))}")
    w = BY_NAME["q06"]
    c.build("q06", "orders", w.rows(spark, sf_dir), SketchSpec(w.keys, "v", ("rid",), ErrorTarget(rel=0.05)))
    for keys in (w.keys, w.keys[:1], w.keys[1:]):
        c.lookup(rewrite.ApproxQuery("orders", keys, (("avg", "v"),)))
    return _table(spark, [{"scheme_id": "q06", **c.cost("q06")}])


@add("c08_coverage", "SELECT status, priority, 100::BIGINT AS samples, true AS covered FROM (SELECT DISTINCT o_orderstatus AS status, o_orderpriority AS priority FROM orders)")
def c08(spark, sf_dir):
    """Coverage of the cost rule's schemes, whose buckets draw several rows, on the sixth production query."""
    w = BY_NAME["q06"]
    c = measures.coverage(w.rows(spark, sf_dir), SketchSpec(w.keys, "v", ("rid",), ErrorTarget(rel=0.05), rule="cost"), 100)
    return c.select(*w.keys, "samples", (F.col("share") >= 0.95).alias("covered"))


@add("m13_cells_production", oracle.strict_sql(BY_NAME["q08"].sql, BY_NAME["q08"].keys, cells=partition.CELLS) + " SELECT brand, type, sum(take)::BIGINT AS strict, count(*) AS buckets FROM buckets GROUP BY ALL")
def cells(spark, sf_dir):
    """Rounded values on the eighth production query: many small groups."""
    w = BY_NAME["q08"]
    rows = w.rows(spark, sf_dir)
    t = profile.with_target(profile.groups(rows, w.keys, "v"), ErrorTarget(rel=0.05))
    return partition.linear_scan(rows, w.keys, "v", t, DELTA, impl="cells").groupBy(*w.keys).agg(F.sum("n_target").alias("strict"), F.count("*").alias("buckets"))
