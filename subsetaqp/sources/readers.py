"""Readers, writers and small operators for the tables around the methods."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.layout import BROADCAST_ROWS
from .workspace import fresh


def with_position(df: DataFrame) -> DataFrame:
    return df.select("*", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row_index"))


def read_files(spark: SparkSession, fmt: str, path: str, schema, mode: str = "PERMISSIVE") -> DataFrame:
    """Delimited, JSON or text files by an explicit schema; ``mode`` says what becomes of bad records."""
    return spark.read.schema(schema).option("mode", mode).format(fmt).load(path)


def round_trip(df: DataFrame, fmt: str) -> DataFrame:
    path = fresh(df.sparkSession, fmt)
    df.write.format(fmt).save(path)
    return read_files(df.sparkSession, fmt, path, df.schema, "FAILFAST")


def partitioned(df: DataFrame, column: str) -> DataFrame:
    path = fresh(df.sparkSession, "partitioned")
    df.repartition(column).write.partitionBy(column).parquet(path)
    return df.sparkSession.read.parquet(path).select(*df.columns)


def bucketed(df: DataFrame, column: str, buckets: int) -> DataFrame:
    name = f"bucketed_{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, column).sortBy(column).option("path", fresh(df.sparkSession, "bucketed")).saveAsTable(name)
    return df.sparkSession.table(name)


def range_join(points: DataFrame, ranges: DataFrame, width: float) -> DataFrame:
    """Points x in [low, high) by an equi-join on buckets of the scale; a range is listed in each bucket it touches."""
    bucket = lambda c: F.floor(F.col(c) / width)
    listed = ranges.withColumn("_b", F.explode(F.sequence(bucket("low"), bucket("high"))))
    return points.withColumn("_b", bucket("x")).join(listed, "_b").where("x >= low and x < high").drop("_b")


def broadcast_within(df: DataFrame) -> DataFrame:
    """A side to join, to be broadcast if it has at most ``BROADCAST_ROWS`` rows; a larger one would not fit the driver, and meets its partners by a shuffle."""
    return df.hint("broadcast") if df.count() <= BROADCAST_ROWS else df


def asof(df: DataFrame, key: str, order: list[str], value: Column) -> DataFrame:
    """(event_id, last): the last value so far, nulls skipped."""
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.select("event_id", F.last(value, ignorenulls=True).over(w).alias("last"))


class _Range(InputPartition):
    def __init__(self, seg: int):
        self.seg = seg


class _Reader(DataSourceReader):
    """One partition a drawn segment; each reads its own directory of the segmented copy only."""

    def __init__(self, options):
        self.path, self.segments = options["path"], [int(x) for x in options["segments"].split(",")]

    def partitions(self):
        return [_Range(s) for s in self.segments]

    def read(self, partition):
        import pyarrow.dataset as ds
        from pyarrow import fs

        at = f"{self.path}/seg_id={partition.seg}"
        store, inner = fs.FileSystem.from_uri(at if "://" in at else "file://" + at.removeprefix("file:"))
        if store.get_file_info(inner).type != fs.FileType.NotFound:
            yield from ds.dataset(inner, filesystem=store, format="parquet").to_batches()


class SegmentSource(DataSource):
    """``spark.read.format("segments").schema(...).option("path", ...).option("segments", "2,7")``."""

    @classmethod
    def name(cls):
        return "segments"

    def reader(self, schema):
        return _Reader(self.options)


def segment_source(df: DataFrame, key: str, size: int, segments: list[int]) -> DataFrame:
    """A segmented copy read through the Python data source."""
    spark = df.sparkSession
    path = fresh(spark, "segments")
    df.withColumn("seg_id", F.expr(f"{key} div {size}")).repartition("seg_id").write.partitionBy("seg_id").parquet(path)
    spark.dataSource.register(SegmentSource)
    return spark.read.format("segments").schema(df.schema).option("path", path).option("segments", ",".join(map(str, segments))).load()
