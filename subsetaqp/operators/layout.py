"""Segments: fixed-length runs of consecutively stored rows, the unit of sampling."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.workspace import written


def segment_by_key(df: DataFrame, key: str, size: int) -> DataFrame:
    """Segments of a dense key 0..n-1; a projection."""
    return df.withColumn("seg_id", F.expr(f"{key} div {size}"))


def segment_by_row_index(df: DataFrame, size: int) -> DataFrame:
    """Segments by stored position: file order, then the row index in the file. One scan, no shuffle of rows.

    ``df`` must be a plain file scan. The offsets are one row a file.
    """
    placed = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    files = df.select(F.col("_metadata.file_path").alias("_file")).groupBy("_file").agg(F.count("*").alias("_n"))
    offsets = files.select("_file", (F.sum("_n").over(Window.orderBy("_file")) - F.col("_n")).alias("_before"))
    out = placed.join(offsets, "_file")  # one row a file: adaptive execution sees how many
    return out.withColumn("seg_id", F.expr(f"(_before + _row) div {size}")).drop("_file", "_row", "_before")


def global_rank(df: DataFrame, order: list[str | Column], name: str = "ord") -> DataFrame:
    """Adds the 1-based rank in a total order without a global window: range shuffle, places in the partition, offsets.

    The sorted rows are written once, since a range shuffle draws its bounds anew each time it runs.
    """
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_place", F.monotonically_increasing_id())
    kept = written(ranged, "ranked").withColumn("_part", F.shiftright("_place", 33))
    parts = kept.groupBy("_part").agg(F.count("*").alias("_n"))
    offsets = parts.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_before"))
    place = F.col("_place") - F.shiftleft(F.col("_part"), 33)
    return kept.join(F.broadcast(offsets), "_part").withColumn(name, F.col("_before") + place + 1).drop("_place", "_part", "_before")


def segment_by_order(df: DataFrame, order: list[str | Column], size: int) -> DataFrame:
    """Segments of the rows in a stated total order, at any size."""
    return global_rank(df, order, "ord").withColumn("seg_id", F.expr(f"(ord - 1) div {size}"))


def coarsen(df: DataFrame, factor: int) -> DataFrame:
    """The storage-block unit: ``factor`` segments to a block."""
    return df.withColumn("seg_id", F.expr(f"seg_id div {factor}"))


def segment_reference(df: DataFrame, order: str | None = None) -> DataFrame:
    """(seg_id, rows and, if asked, first and last place)."""
    more = [F.min(order).alias("first_row"), F.max(order).alias("last_row")] if order else []
    return df.groupBy("seg_id").agg(F.count("*").alias("rows"), *more)


#: Segments of one directory of the physical layout.
BLOCK_OF = 1024


def with_block(df: DataFrame, block_of: int = BLOCK_OF) -> DataFrame:
    return df.withColumn("seg_block", F.expr(f"cast(seg_id div {block_of} as int)"))


def write_segmented(df: DataFrame, path: str, block_of: int = BLOCK_OF, rows_per_group: int | None = None) -> None:
    """One directory a block of segments, rows sorted by segment, so that drawn segments prune directories and row groups."""
    out = with_block(df, block_of).repartitionByRange("seg_id").sortWithinPartitions("seg_block", "seg_id").write.partitionBy("seg_block")
    if rows_per_group:
        out = out.option("parquet.block.row.count.limit", rows_per_group)
    out.parquet(path)


#: Drawn segments that one scan may list in the plan itself, scans of one read, and segments that may be broadcast.
LISTED, SCANS, BROADCAST_ROWS = 256, 32, 1_000_000


def _ranges(ids: list[int]) -> list[tuple[int, int]]:
    """Sorted numbers as [first, last] runs."""
    out: list[tuple[int, int]] = []
    for i in ids:
        if out and i == out[-1][1] + 1:
            out[-1] = (out[-1][0], i)
        else:
            out.append((i, i))
    return out


def _listed(rows: DataFrame, ids: list[int], block_of: int) -> DataFrame:
    """One scan of the segments ``ids``, named in its filters."""
    among = " or ".join(f"seg_id between {a} and {b}" if b > a else f"seg_id = {a}" for a, b in _ranges(ids)) or "false"
    return rows.where(F.col("seg_block").isin(sorted({i // block_of for i in ids}))).where(among)


def read_segments(spark, path: str, draws: DataFrame, block_of: int = BLOCK_OF, broadcast_rows: int = BROADCAST_ROWS, listed: int = LISTED, rows: DataFrame | None = None) -> DataFrame:
    """All rows of the drawn segments, each once.

    Few segments are listed, ``listed`` in each of at most ``SCANS`` scans: their directories are partition filters and
    their ranges reach the row groups. More are a broadcast whose blocks prune directories at run time, not row groups.
    Beyond ``broadcast_rows`` only the blocks are, far fewer, and the segments are matched by a shuffle. ``draws`` should
    be a written table: it is looked at first. ``rows`` is the table at ``path`` if it has been listed already.
    """
    wanted = with_block(draws.select("seg_id").distinct(), block_of).where("seg_id >= 0")  # a filter, so that Spark prunes by it
    rows = rows or spark.read.parquet(path)
    few = wanted.limit(listed * SCANS + 1).collect()
    if len(few) <= listed * SCANS:
        ids = sorted(r.seg_id for r in few)
        return reduce(DataFrame.union, [_listed(rows, ids[i : i + listed], block_of) for i in range(0, max(1, len(ids)), listed or 1)])
    if wanted.limit(broadcast_rows + 1).count() <= broadcast_rows:
        return rows.join(F.broadcast(wanted), ["seg_block", "seg_id"], "left_semi")
    return rows.join(F.broadcast(wanted.select("seg_block").distinct()), "seg_block", "left_semi").join(wanted, ["seg_block", "seg_id"], "left_semi")


class Segmented:
    """A table in the physical layout that ``write_segmented`` makes; its files are listed once."""

    def __init__(self, spark, path: str, block_of: int = BLOCK_OF, schema=None):
        self.spark, self.path, self.block_of = spark, path, block_of
        self.rows = spark.read.schema(schema).parquet(path) if schema else spark.read.parquet(path)

    def read(self, draws: DataFrame, **limits) -> DataFrame:
        return read_segments(self.spark, self.path, draws, self.block_of, rows=self.rows, **limits)


def drawn_rows(rows: DataFrame | Segmented, draws: DataFrame) -> DataFrame:
    """The rows of the drawn segments: pruned from a segmented table, by a semi-join with a scan from any other."""
    if isinstance(rows, Segmented):
        return rows.read(draws)
    return rows.join(draws.select("seg_id").distinct(), "seg_id", "left_semi")
