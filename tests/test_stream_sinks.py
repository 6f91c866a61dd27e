"""What streams leave on the driver."""

from pyspark.sql import functions as F

from boundsketch.queries import QUERIES, relational


def test_memory_sink_holds_counts_only(spark, small, monkeypatch):
    held = []
    table = spark.table
    monkeypatch.setattr(type(spark), "table", lambda self, name: held.append(table(name)) or held[-1])
    want = {r["event_type"]: r["count"] for r in spark.read.parquet(f"{small}/events.parquet").groupBy("event_type").count().collect()}
    assert {r["event_type"]: r["n"] for r in QUERIES["op_sink_memory"](spark, small).collect()} == want
    assert held[0].count() == len(want)


def test_deduplicated_rows_stay_off_the_driver(spark, small, monkeypatch):
    """No table in memory, and rows that come twice count once."""
    monkeypatch.setattr(type(spark), "table", lambda self, name: (_ for _ in ()).throw(AssertionError("rows in the driver's memory")))
    month = spark.read.parquet(f"{small}/events.parquet").filter((F.col("ts") >= "2024-01-01") & (F.col("ts") < "2024-01-31")).count()
    assert QUERIES["op_stream_deduplicate"](spark, small).first()["n"] == month
    assert month > 0 and relational.ARRIVALS
