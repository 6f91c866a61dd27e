"""Event-time windows, late rows, and sketch maintenance by micro-batch."""

from __future__ import annotations

import datetime

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import maintain, sketch
from ..spec import SketchSpec


def with_event_time(df: DataFrame, time: str) -> DataFrame:
    """Watermarks need a timestamp with zone; the session must run in UTC so that nothing shifts."""
    if df.sparkSession.conf.get("spark.sql.session.timeZone") not in ("UTC", "Etc/UTC", "Z"):
        raise ValueError("event-time operators need spark.sql.session.timeZone=UTC")
    return df.withColumn(time, F.col(time).cast("timestamp"))


def tumbling(df: DataFrame, time: str, width: str, keys: list[str], x: str, late: str | None = None) -> DataFrame:
    e = with_event_time(df, time)
    e = e.withWatermark(time, late) if late else e
    return e.groupBy(F.window(time, width), *keys).agg(F.count("*").alias("rows"), F.sum(x).alias("total"))


def sliding(df: DataFrame, time: str, width: str, step: str, keys: list[str], x: str, late: str | None = None) -> DataFrame:
    e = with_event_time(df, time)
    e = e.withWatermark(time, late) if late else e
    return e.groupBy(F.window(time, width, step), *keys).agg(F.count("*").alias("rows"), F.sum(x).alias("total"))


def sessions(df: DataFrame, time: str, gap: str, keys: list[str], x: str) -> DataFrame:
    return with_event_time(df, time).groupBy(F.session_window(time, gap), *keys).agg(F.count("*").alias("rows"), F.sum(x).alias("total"))


def deduplicate(df: DataFrame, time: str, ids: list[str], late: str) -> DataFrame:
    """The first arrival of each id, remembered as long as it may be late."""
    return with_event_time(df, time).withWatermark(time, late).dropDuplicatesWithinWatermark(ids)


def late_rows(df: DataFrame, time: str, watermark: str) -> DataFrame:
    """Rows before a watermark: dropped from windows, counted so that populations stay known."""
    return df.filter(F.col(time) < F.lit(watermark).cast("timestamp_ntz")).agg(F.count("*").alias("late_rows"))


class LandmarkStream:
    """Keeps a sketch as batches arrive: the first builds it, later ones are appended.

    State is versioned Parquet under ``folder``: batch k writes version k from version k - 1, so a replayed batch writes the same again.
    """

    def __init__(self, spark: SparkSession, folder: str, spec: SketchSpec):
        self.spark, self.folder, self.spec = spark, folder, spec

    def handle(self, batch: DataFrame, batch_id: int) -> None:
        state = sketch.build(batch, self.spec) if batch_id == 0 else maintain.append(self.load(batch_id - 1), batch, batch)
        sketch.save(state, f"{self.folder}/{batch_id}")

    def load(self, batch_id: int) -> sketch.Sketch:
        return sketch.load(self.spark, f"{self.folder}/{batch_id}", self.spec)


class SlidingStream(LandmarkStream):
    """Keeps a sliding window: each batch is one step's new rows.

    A step reads the stored sketch, its counters and the batch. Raw slices stay under ``folder``/slices until they expire, for
    groups that must be rebuilt; expired ones are removed.
    """

    def __init__(self, spark: SparkSession, folder: str, spec: SketchSpec, time: str, window_hours: int, step_hours: int, start: str, allocation: str = "threshold"):
        super().__init__(spark, folder, spec)
        self.time, self.window, self.step, self.begin, self.allocation = time, window_hours, step_hours, start, allocation

    def edge(self, batch_id: int) -> str:
        """The start of the window after this batch; the first batch fills the window."""
        return str(datetime.datetime.fromisoformat(self.begin) + datetime.timedelta(hours=batch_id * self.step))

    def handle(self, batch: DataFrame, batch_id: int) -> None:
        name = f"{self.folder}/{batch_id}"
        batch.write.mode("overwrite").parquet(f"{self.folder}/slices/{batch_id}")
        new = self.spark.read.parquet(f"{self.folder}/slices/{batch_id}")
        if batch_id == 0:
            moved = maintain.open_window(new, self.spec, self.time, self.step, origin=self.begin)
        else:
            edge = self.edge(batch_id)
            live = self.spark.read.parquet(*self.slices(batch_id)).filter(F.col(self.time) >= F.lit(edge).cast("timestamp_ntz"))
            moved = maintain.advance(self.load_window(batch_id - 1), new, edge, live, self.allocation).window
        sketch.save(moved.sketch, name)
        moved.counters.write.mode("overwrite").parquet(f"{name}/counters")
        moved.totals.write.mode("overwrite").parquet(f"{name}/totals")
        self.expire(batch_id)

    def load_window(self, batch_id: int) -> maintain.Window:
        name = f"{self.folder}/{batch_id}"
        return maintain.Window(self.load(batch_id), self.spark.read.parquet(f"{name}/counters"), self.spark.read.parquet(f"{name}/totals"), self.time, self.step, self.begin)

    def slices(self, batch_id: int) -> list[str]:
        """Stored slices with rows in the window after this batch; slice 0 is the first whole window."""
        first = max(1, batch_id - self.window // self.step + 1)
        kept = [*([0] if batch_id * self.step < self.window else []), *range(first, batch_id + 1)]
        return [f"{self.folder}/slices/{k}" for k in kept]

    def expire(self, batch_id: int) -> None:
        """Remove the slice that left the window a step ago; a replay of this batch does not need it."""
        gone = batch_id - 1 - self.window // self.step
        for k in [0] if gone == 0 else [gone] if gone > 0 else []:
            path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/slices/{k}")
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)
