import pytest
from pyspark.sql import functions as F

from boundsketch.operators import baselines, estimate, locate, maintain, measures, partition, profile, sketch
from boundsketch.operators import scheme as schemes
from boundsketch.plans import catalog, rewrite
from boundsketch.queries import methods
from boundsketch.sources import readers
from boundsketch.spec import ErrorTarget, SketchSpec
from boundsketch.streaming import windows

FIVE = ErrorTarget(rel=0.05)


def frame(spark, rows):
    return spark.createDataFrame([(g, x, str(i)) for i, (g, x) in enumerate(rows)], "g string, v double, rid string")


def spec(rule="strict", **more):
    return SketchSpec(("g",), "v", ("rid",), more.pop("target", FIVE), rule=rule, **more)


@pytest.fixture(scope="module")
def events(spark, small):
    return methods.events(spark, small).withColumnRenamed("event_type", "g").cache()


@pytest.mark.parametrize("rule", ["uniform", "strict", "cost"])
def test_weights_sum_to_the_population_and_errors_stay_below_target(events, rule):
    s = sketch.build(events, spec(rule))
    got = {r["g"]: r for r in estimate.answers(s).collect()}
    weights = {r["g"]: r["w"] for r in s.rows.groupBy("g").agg(F.sum("row_weight").alias("w")).collect()}
    for r in estimate.exact(events, ["g"], "v").collect():
        a = got[r["g"]]
        assert weights[r["g"]] == pytest.approx(r["exact_count"])
        assert a["count"] == r["exact_count"] and a["avg_joint"] <= a["avg_err"] + 1e-9
        assert abs(a["avg"] - r["exact_avg"]) <= 0.05 * r["exact_avg"]
        assert a["sum"] == pytest.approx(a["avg"] * a["count"])


def test_plain_average_of_the_sketch_misses_the_target(events):
    rows = sketch.build(events, spec()).rows
    exact = {r["g"]: r["exact_avg"] for r in estimate.exact(events, ["g"], "v").collect()}
    wrong = {r["g"]: r["avg"] for r in estimate.weighted(rows, ["g"], "v", "unweighted").collect()}
    right = {r["g"]: r["avg"] for r in estimate.weighted(rows, ["g"], "v").collect()}
    assert all(abs(wrong[g] - exact[g]) > 0.05 * exact[g] >= abs(right[g] - exact[g]) for g in exact)


def test_schemes_are_valid(events):
    t = profile.with_target(profile.groups(events, ["g"], "v"), FIVE)
    for s in (partition.linear_scan(events, ["g"], "v", t, 0.95), partition.linear_scan(events, ["g"], "v", t, 0.95, "cost"), partition.uniform(events, ["g"], "v", t, 0.95), partition.single_cut(events, ["g"], "v", t, 0.95), partition.equal_width(events, ["g"], "v", t, 0.95, 7)):
        c = schemes.check(s, events, ["g"], "v", t, 0.95)
        assert c.filter("NOT (disjoint AND covered)").isEmpty()


def test_all_lookups_agree(events):
    s = schemes.design(events.filter("event_id % 3 = 0"), spec())
    want = None
    for strategy in ("range_join", "binned_join", "broadcast_search", "asof_window"):
        got = sorted((r["rid"], r["bucket_id"] or 0) for r in locate.assign(events, s, ["g"], "v", strategy).select("rid", "bucket_id").collect())
        want = want or got
        assert got == want


def test_edges(spark):
    flat = frame(spark, [("a", 5.0)] * 100 + [("one", 3.0), ("null", None), ("null", 2.0)])
    s = sketch.build(flat, spec())
    assert {r["g"]: r["n"] for r in s.rows.groupBy("g").agg(F.count("*").alias("n")).collect()} == {"a": 1, "one": 1, "null": 1}
    assert sketch.build(flat.limit(0), spec()).rows.count() == 0
    with pytest.raises(Exception, match="finite"):
        profile.groups(frame(spark, [("a", float("nan"))]), ["g"], "v").collect()
    with pytest.raises(Exception, match="mean other than 0"):
        sketch.build(frame(spark, [("a", -1.0), ("a", 1.0)]), spec()).rows.collect()
    negative = sketch.build(frame(spark, [("a", -10.0 - i % 7) for i in range(200)]), spec(target=ErrorTarget(abs=0.5)))
    a = estimate.answers(negative).first()
    assert abs(a["avg"] + sum(10 + i % 7 for i in range(200)) / 200) <= 0.5
    with pytest.raises(ValueError, match="ablation"):
        spec("printed")
    with pytest.raises(Exception, match="limited"):
        t = profile.with_target(profile.groups(flat, ["g"], "v"), FIVE)
        partition.full_dp(flat, ["g"], "v", t, 0.95, max_n=50).collect()


def test_landmark_bounds_never_grow(spark, events):
    old, new = events.filter("event_id < 600"), events.filter("event_id >= 600")
    first = sketch.build(old, spec("cost"))
    kept = maintain.append(first, old, new)
    assert kept.scheme.agg(F.sum("population")).first()[0] == events.count()
    before = {r["g"]: r["avg_err"] for r in estimate.answers(first).collect()}
    after = {r["g"]: r["avg_err"] for r in estimate.answers(kept).collect()}
    assert all(after[g] <= before[g] * 1.2 for g in before)
    assert kept.rows.filter("bucket_id = 0 AND row_weight <> 1").isEmpty()


@pytest.mark.parametrize("allocation", ["free", "slice", "threshold"])
def test_sliding_keeps_the_live_population(events, allocation):
    s = sketch.build(readers.log_range(events, "ts", "2024-01-01", "2024-01-20"), spec("cost", target=ErrorTarget(rel=0.2)))
    out = maintain.slide(s, readers.log_range(events, "ts", "2024-01-01", "2024-01-20"), readers.log_range(events, "ts", "2024-01-20", "2024-01-22"), "ts", "2024-01-03", allocation)
    live = {r["g"]: r["count"] for r in readers.log_range(events, "ts", "2024-01-03", "2024-01-22").groupBy("g").count().collect()}
    got = {r["g"]: r["w"] for r in out.sketch.rows.groupBy("g").agg(F.sum("row_weight").alias("w")).collect()}
    assert got == pytest.approx(live)


def test_rewriting_and_catalogue(spark, events, tmp_path):
    events.createOrReplaceTempView("test_events")
    c = catalog.Catalog(spark, f"file://{tmp_path}")
    meta = rewrite.SketchMeta("one", "test_events", ("g",), "v", None, FIVE, build_seconds=8.0)
    c.register(meta, sketch.build(events, spec()))
    assert c.load("one")[0] == meta
    query = rewrite.parse(spark, "SELECT g, avg(v) AS a, count(*) AS n FROM test_events GROUP BY g", FIVE)
    assert c.lookup(query) and c.lookup(query) and c.amortised_seconds("one") == 4.0
    out = rewrite.sql(spark, "SELECT g, sum(v) FROM test_events WHERE g = 'view' GROUP BY g", FIVE, c.entries).collect()
    assert [r["g"] for r in out] == ["view"] and out[0]["certified"] and out[0]["sum_lo"] <= out[0]["sum"] <= out[0]["sum_hi"]
    exact = rewrite.sql(spark, "SELECT g, max(v) FROM test_events GROUP BY g", FIVE, c.entries).first()
    assert not exact["certified"]
    assert rewrite.sql(spark, "SELECT count(*) AS n FROM test_events", FIVE, c.entries).first()["n"] == events.count()
    for name, q, want in methods.CASES:
        assert rewrite.eligible(q, methods.META)[0] is want, name


def test_combination_bounds(spark):
    df = spark.createDataFrame([(10.0, 1.0, 5.0, 1.0, 0.0)], "a double, ea double, b double, eb double, z double")
    i, j, o = (estimate.Interval.around(F.col(v), F.col(e)) for v, e in (("a", "ea"), ("b", "eb"), ("z", "eb")))
    got = df.select(*(c for x in (i + j, i - j, i * j, i / j, i / o) for c in (x.lo, x.hi))).first()
    assert got[:6] == (13, 17, 3, 7, 36, 66)
    assert got[6] == pytest.approx(9 / 6) and got[7] == pytest.approx(11 / 4) and got[8:] == (float("-inf"), float("inf"))


def test_measures_and_baselines(spark, events):
    assert measures.timed(spark, lambda: events.groupBy("g").count())["machine_s"] > 0
    online = baselines.online(events, ["g"], "v", ["rid"], ErrorTarget(rel=0.9)).collect()
    assert online and all(r["bound"] >= 0 for r in online)
    boot = baselines.bootstrap(events, ["g"], "v", ["rid"], 30).collect()
    assert all(r["lo"] <= r["avg"] <= r["hi"] for r in boot)
    c = measures.coverage(events, spec(target=ErrorTarget(rel=0.2)), 50).collect()
    assert all(r["share"] >= 0.95 for r in c)


def plan(df):
    return df._jdf.queryExecution().toString()


def test_plans(spark, small, events):
    e = methods.events(spark, small)
    assert "PushedFilters: [IsNotNull(ts), GreaterThanOrEqual(ts" in plan(readers.log_range(spark.read.parquet(f"{small}/events.parquet"), "ts", "2024-01-03", "2024-01-04"))
    s = schemes.design(e, methods.spec(impl="arrow"))
    placed = plan(locate.assign(e, s, ["event_type"], "v"))
    assert "CartesianProduct" not in placed and "BroadcastNestedLoopJoin" not in placed
    built = sketch.build(e, methods.spec(impl="arrow"))
    drawn = built.rows._jdf.queryExecution().optimizedPlan().toString()  # the window's input is cut by the rank threshold
    assert drawn.index("Window") < drawn.index("conv(")


def test_streams(spark, small, tmp_path):
    e = methods.events(spark, small).withColumnRenamed("event_type", "g")
    request = spec("cost", target=ErrorTarget(rel=0.2))
    keeper = windows.SlidingStream(spark, str(tmp_path / "s"), request, "ts", 48, 24, "2024-01-01")
    for k, (a, b) in enumerate([("2024-01-01", "2024-01-03"), ("2024-01-03", "2024-01-04"), ("2024-01-04", "2024-01-05")]):
        keeper.handle(readers.log_range(e, "ts", a, b), k)
    again = keeper.load(2).rows.agg(F.sum("row_weight")).first()[0]
    assert again == pytest.approx(readers.log_range(e, "ts", "2024-01-03", "2024-01-05").count())
    with pytest.raises(ValueError, match="schema"):
        readers.read(spark, str(tmp_path), "csv")


def test_schemes_are_alike_in_any_plan_and_stored_rows_lie_in_their_buckets(spark, tmp_path):
    rows = spark.range(60_000).selectExpr("'a' AS g", "pow(id % 7919, 1.7) + id % 13 AS v", "CAST(id AS STRING) AS rid")
    for rule in ("strict", "cost"):
        options = {"chunk": 16}
        one, two = (schemes.design(rows.repartition(n), spec(rule, options=options)).select("lo", "hi", "population", "n_target").orderBy("lo").collect() for n in (3, 11))
        assert one == two and len(one) >= 5
        c = catalog.Catalog(spark, f"file://{tmp_path}/{rule}")
        c.register(rewrite.SketchMeta("s", "t", ("g",), "v", None, FIVE), sketch.build(rows.repartition(9), spec(rule, options=options)))
        s = c.load("s")[1]
        outside = s.rows.join(s.scheme, ["g", "bucket_id"], "left").filter("lo IS NULL OR v < lo OR v > hi")
        assert outside.isEmpty() and s.rows.agg(F.sum("row_weight")).first()[0] == pytest.approx(60_000)


def test_rounded_values_cost_few_buckets_more(events):
    t = profile.with_target(profile.groups(events, ["g"], "v"), FIVE)
    exact, rounded = (partition.linear_scan(events, ["g"], "v", t, 0.95, impl=i) for i in ("arrow", "cells"))
    assert exact.count() <= rounded.count() <= exact.count() * (1 + 2 / partition.CELLS) + 5
    assert schemes.check(rounded, events, ["g"], "v", t, 0.95).filter("NOT (disjoint AND covered AND within)").isEmpty()


def test_counts_and_coarser_answers_are_certified_only_where_they_hold(spark):
    rows = [("a" if i % 2 else "b", "x" if i % 4 < 2 else "y", None if i % 4 == 0 else float(100 + i % 9 if i % 2 else -101 - i % 9), i if i % 3 else None, str(i)) for i in range(400)]
    df = spark.createDataFrame(rows, "g string, h string, v double, o int, rid string")
    request = SketchSpec(("g", "h"), "v", ("rid",), FIVE)
    held = [(rewrite.SketchMeta("s", "t", ("g", "h"), "v", None, FIVE), sketch.build(df, request))]
    ask = lambda keys, *aggregates: rewrite.answer(rewrite.ApproxQuery("t", keys, aggregates), df, held).collect()
    assert sum(r["count"] for r in ask(("g",), ("count", "*"))) == 400 and all(r["certified"] for r in ask(("g",), ("count", "*")))
    assert sum(r["count"] for r in ask(("g",), ("count", "v"))) == 300
    other = ask(("g",), ("count", "o"))
    assert sum(r["count"] for r in other) == sum(i % 3 > 0 for i in range(400)) and not any(r["certified"] for r in other)
    exact = {r["h"]: r["m"] for r in df.groupBy("h").agg(F.avg("v").alias("m")).collect()}
    for r in ask(("h",), ("avg", "v")):  # parts of both signs: the bound is wide against the mean
        assert abs(r["avg"] - exact[r["h"]]) <= 0.05 * abs(exact[r["h"]]) + 1e-9


def test_groups_may_have_targets_of_their_own(events):
    both = events.withColumn("rel", F.explode(F.array(F.lit("0.05"), F.lit("0.2"))))
    s = sketch.build(both, SketchSpec(("rel", "g"), "v", ("rid",), ErrorTarget(by="rel"), rule="cost"))
    alone = {rel: sketch.build(events, spec("cost", target=ErrorTarget(rel=rel))).rows.count() for rel in (0.05, 0.2)}
    assert {float(r["rel"]): r["count"] for r in s.rows.groupBy("rel").count().collect()} == alone


def test_windows_begin_with_slices_and_rebuild_only_failing_groups(events):
    w = maintain.open_window(readers.log_range(events, "ts", "2024-01-01", "2024-01-11"), spec("cost", target=ErrorTarget(rel=0.3)), "ts", 24)
    fresh, live = (readers.log_range(events, "ts", a, "2024-01-12") for a in ("2024-01-11", "2024-01-02"))
    with pytest.raises(ValueError, match="slice"):
        maintain.advance(w, fresh, "2024-01-02 05:00:00", live)
    out = maintain.advance(w, fresh, "2024-01-02", live)
    assert out.window.counters.agg(F.sum("rows")).first()[0] == live.count()
    fine = {r["g"] for r in out.state.filter("NOT rebuild").select("g").distinct().collect()}
    kept = {(r["g"], r["rid"]) for r in out.sketch.rows.filter("ts < '2024-01-11'").collect()}
    before = {(r["g"], r["rid"]) for r in w.sketch.rows.filter("ts >= '2024-01-02'").collect()}
    assert {x for x in kept if x[0] in fine} == {x for x in before if x[0] in fine}


@pytest.mark.parametrize("rank_fn", ["xxhash64", "md5"])
def test_large_buckets_are_dealt_to_parts_and_keep_the_same_rows(spark, monkeypatch, rank_fn):
    """Three buckets: 900 of 4000 rows, all of 500, one of 300."""
    rows = spark.range(4800).select(F.when(F.col("id") < 4000, 1).when(F.col("id") < 4500, 2).otherwise(3).cast("long").alias("bucket_id"), F.lit("g").alias("g"), F.col("id").cast("string").alias("rid"))
    limits = spark.createDataFrame([("g", 1, 4000, 900), ("g", 2, 500, 500), ("g", 3, 300, 1)], "g string, bucket_id long, population long, n_target long")

    def draw():
        kept = sketch.reservoir(rows, limits, ["g"], ["rid"], rank_fn)
        assert set(kept.columns) == {*rows.columns, "rank_key", "row_weight"}
        return sorted(map(tuple, kept.select("bucket_id", "rid", "rank_key", "row_weight").collect()))

    together = draw()
    monkeypatch.setattr(sketch, "PART_ROWS", 64)
    assert draw() == together
    ranks = sorted((r["rank_key"], r["rid"]) for r in rows.filter("bucket_id = 1").withColumn("rank_key", sketch.rank_key(["rid"], 7, rank_fn)).collect())
    assert sorted((x[2], x[1]) for x in together if x[0] == 1) == ranks[:900]
    assert {b: round(sum(x[3] for x in together if x[0] == b)) for b in (1, 2, 3)} == {1: 4000, 2: 500, 3: 300}
