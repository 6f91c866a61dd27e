"""Queries against DuckDB on the smallest tables: a cross-section here, all of them in the driver's run."""

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from boundsketch import queries

NAMES = ["m02_size", "m08_single_cut", "m09b_best", "m10_check", "m13c_strict_arrow", "m13d_strict_fold", "m13f_strict_gap", "m17_reservoir", "m18_sketch_rows", "m20_avg", "m23c_union", "m25_landmark", "m27_slide_counters", "b05_online", "e06_q07", "e06_sizes_q08", "w13", "w25", "c09_tightness", "op_join_as_of", "op_join_interval", "op_source_csv"]


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


def plain(v):
    if v is None or v is pd.NA or (isinstance(v, float) and v != v):
        return None
    return round(float(v), 2) if isinstance(v, float) else v


def rows(frame):
    names = sorted(frame.columns)
    return sorted((tuple(map(plain, r)) for r in frame[names].itertuples(index=False, name=None)), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_oracle(spark, small, duck, name):
    got, want = rows(queries.QUERIES[name](spark, small).toPandas()), rows(duck.execute(queries.ORACLES[name]).df())
    assert len(got) == len(want)
    for a, b in zip(got, want, strict=True):
        for v, w in zip(a, b, strict=True):
            assert v == (pytest.approx(w, rel=1e-6, abs=0.02) if isinstance(w, float) else w)


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() == 5
    assert set(queries.ORACLES) <= set(queries.QUERIES) <= set(entry.queries())
