"""Queries that made their data up before: now they read a given table, as their SQL does."""

import pytest
from test_oracles import duck, rows  # noqa: F401

from boundsketch import queries

NAMES = {"b01_tiny_uniform": "events", "m11_full_dp": "events", "m11_tiny_full_dp": "events", "m11b_curve": "events", "m12_tiny_equal_dp": "events", "m13_tiny_strict_fold": "events", "m13b_tiny_cost": "events", "c13_input_sharing": "lineitem", "e05_zipf_confidence": "events", "e05_zipf_confidence_cost": "events"}


@pytest.mark.parametrize("name", NAMES)
def test_reads_its_table(spark, small, duck, name, monkeypatch):  # noqa: F811
    read, seen = type(spark.read).parquet, []
    monkeypatch.setattr(type(spark.read), "parquet", lambda self, *paths: seen.extend(paths) or read(self, *paths))
    got, want = rows(queries.QUERIES[name](spark, small).toPandas()), rows(duck.execute(queries.ORACLES[name]).df())
    assert f"{small}/{NAMES[name]}.parquet" in seen
    assert len(got) == len(want) > 0
    for a, b in zip(got, want, strict=True):
        assert a == pytest.approx(b, rel=1e-6, abs=0.02) if all(isinstance(x, (int, float)) for x in a) else a == b


def test_exact_optimiser_meets_every_event(spark, small):
    """It took one of five hundred stretches before."""
    ids = [r[0] for r in spark.read.parquet(f"{small}/events.parquet").select("event_id").collect()]
    got = queries.QUERIES["m11_full_dp"](spark, small).collect()
    assert sorted(int(r["g"]) for r in got) == sorted({i // 30 for i in ids})
    assert sum(r["rows"] for r in got) == len(ids)
    assert all(r["feasible"] and r["not_above_strict"] for r in got)
