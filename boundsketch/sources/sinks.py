"""Writers: sketch stores and stream sinks."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql.streaming import StreamingQuery


def store(df: DataFrame, path: str, partition_by: Sequence[str] = (), mode: str = "overwrite") -> None:
    """Partitioned Parquet; partitions such as scheme_id and slice are pruned on reading."""
    df.write.mode(mode).partitionBy(*partition_by).parquet(path)


def store_bucketed(df: DataFrame, name: str, buckets: int, keys: Sequence[str], mode: str = "overwrite") -> None:
    """A table bucketed and sorted by its keys, so that joins and aggregations by them need no shuffle."""
    df.write.mode(mode).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def per_batch(stream: DataFrame, handle: Callable[[DataFrame, int], None], checkpoint: str, once: bool = True) -> StreamingQuery:
    """Hand each micro-batch and its id to ``handle``; writing under the id makes a replay harmless."""
    writer = stream.writeStream.foreachBatch(handle).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def memory(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> StreamingQuery:
    """A table on the driver: for results that fit there, such as ``complete`` aggregates, whose state needs a shared ``checkpoint``."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def files(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """What a stream has at hand, appended to Parquet files by the executors, each batch once."""
    return stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
