"""Structured Streaming: windows, deduplication, joins, state, and the occurrence map kept up at ingest."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter

from ..operators.occurrence_map import build_map
from ..sources.workspace import fresh


def read_stream(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    """Parquet files of a folder as they come."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def with_event_time(df: DataFrame, column: str = "ts") -> DataFrame:
    """Watermarks need TIMESTAMP; the given tables hold TIMESTAMP_NTZ."""
    return df.withColumn(column, F.col(column).cast("timestamp"))


def finish(writer: DataStreamWriter, seconds: int = 300) -> None:
    """Runs a query over what is there, then ends it."""
    query = writer.trigger(availableNow=True).start()
    try:
        if not query.awaitTermination(seconds):
            raise TimeoutError("the stream did not end")
    finally:
        query.stop()


def to_table(df: DataFrame, mode: str = "append") -> DataFrame:
    """The stream's result as a batch table, through files in the work folder (append) or replaced whole (complete)."""
    spark = df.sparkSession
    out, checkpoint = fresh(spark, "stream-out"), fresh(spark, "stream-checkpoint")
    writer = df.writeStream.option("checkpointLocation", checkpoint)
    if mode == "append":
        finish(writer.outputMode("append").format("parquet").option("path", out))
    else:
        finish(writer.outputMode(mode).foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(out)))
    return spark.read.schema(df.schema).parquet(out)


def stream_map(stream: DataFrame, columns: list[str], path: str, checkpoint: str) -> None:
    """The occurrence map at ingest: each micro-batch adds its counts under its batch id, so a batch run again replaces its own."""

    def add(batch: DataFrame, batch_id: int) -> None:
        build_map(batch, columns).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    finish(stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint))


def read_map(spark: SparkSession, path: str) -> DataFrame:
    """The map of all batches; a segment that two batches touched is summed."""
    return spark.read.option("basePath", path).parquet(f"{path}/batch=*").groupBy("column", "value", "seg_id").agg(F.sum("occ").alias("occ"))


def running_counts(stream: DataFrame, key: str) -> DataFrame:
    """A running count for each key, kept by a stateful operator that Spark checkpoints."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def count(keys, frames, state: GroupState):
        total = state.get[0] if state.exists else 0
        for pdf in frames:
            total += len(pdf)
        state.update((total,))
        yield pd.DataFrame({"key": [str(keys[0])], "occ": [total]})

    return stream.groupBy(key).applyInPandasWithState(count, "key string, occ long", "occ long", "update", GroupStateTimeout.NoTimeout)


def copies(df: DataFrame, parts: int, order: str) -> str:
    """The rows as ``parts`` files in order, for a file stream."""
    path = fresh(df.sparkSession, f"stream-in-{uuid.uuid4().hex[:6]}")
    for k in range(parts):
        df.where(F.col("_part") == k).drop("_part").coalesce(1).write.mode("append").parquet(path)
    return path
