"""All steps of a sliding window in one job, against the steps one by one."""

import pytest
from pyspark.sql import functions as F

from boundsketch.operators import maintain, replay
from boundsketch.queries import window_queries as wq
from boundsketch.spec import ErrorTarget, SketchSpec

DATA = "/root/testdata/sf0.01"
COLUMNS = ["split", "rel", "step", "live", "kept", "rebuilt_groups", "within", "rebuilt_size", "ratio"]


def rows(df):
    return sorted(map(tuple, df.select(*COLUMNS).collect()))


def test_sliding_run_equals_single_steps(spark, monkeypatch):
    """The same steps, once replayed by group and once, for one group, by the loop that larger groups need."""
    bounds = ("0.05", "0.2")
    monkeypatch.setattr(wq, "_RUNS", {})
    request = SketchSpec(wq.PANEL, "v", ("rid",), ErrorTarget(by="rel"), rule="cost", rank_fn="md5")
    steps = wq.stepwise(wq.panel(spark, DATA, bounds), request, 120, 12)
    want = rows(steps.withColumn("ratio", F.round(F.col("kept") / F.col("rebuilt_size"), 4)))
    monkeypatch.setattr(maintain, "advance", lambda *a, **k: pytest.fail("a step of its own for groups that fit a task"))
    got = rows(wq.sliding_run(spark, DATA, 120, 12, bounds))
    assert got == want and len(got) == 16 and sum(r[5] for r in got) > 0


def test_groups_that_do_not_fit_are_not_lost(spark, monkeypatch):
    asked = []

    def loop(e, request, window, step):
        asked.append({tuple(r) for r in e.select("split", "g").distinct().collect()})
        return replay.sliding(e, request, "ts", wq.hour(0), window, step, 2).groupBy("split", "rel", "step").agg(F.sum("live").alias("live"), F.sum("kept").alias("kept"), F.count_if("rebuilt").alias("rebuilt_groups"), F.every("within").alias("within"), F.sum("rebuilt_size").alias("rebuilt_size"))

    monkeypatch.setattr(wq, "_RUNS", {})
    want = rows(wq.sliding_run(spark, DATA, 120, 24, ("0.1",)))
    biggest = wq.panel(spark, DATA, ("0.1",)).groupBy("split", "g").count().orderBy(F.desc("count")).first()
    monkeypatch.setattr(wq, "_RUNS", {})
    monkeypatch.setattr(wq, "stepwise", loop)
    monkeypatch.setattr(replay, "MOST_ROWS", biggest["count"] - 1)
    assert rows(wq.sliding_run(spark, DATA, 120, 24, ("0.1",))) == want
    assert (biggest["split"], biggest["g"]) in asked[0]


def test_group_that_pauses_and_returns_is_kept_whole(spark):
    """Values outside all buckets, an empty window, and rows after it."""
    at = lambda h: f"2024-01-01 {h:02d}:30:00"
    made = [("a", at(h), v, f"{h}-{v}") for h in (0, 1, 6, 7) for v in (1, 2, 3, 500 + h)] + [("b", at(7), 9, "b")] + [(None, at(1), 1, "n"), ("a", at(1), None, "m")]
    df = spark.createDataFrame(made, "g string, ts string, v long, rid string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    out = replay.sliding(df, SketchSpec(["g"], "v", ("rid",), ErrorTarget(rel=0.1), rule="cost", rank_fn="md5"), "ts", "2024-01-01", 2, 1, 6)
    found = {(r["g"], r["step"]): r for r in out.collect()}
    assert set(found) == {("a", 1), ("a", 5), ("a", 6), ("b", 6)}
    assert [found["a", k]["live"] for k in (1, 5, 6)] == [4, 4, 8] and found["a", 5]["kept"] == 4 and found["b", 6]["kept"] == 1
    assert all(r["within"] for r in found.values())
