"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def actual_error(estimate: Column, exact: Column) -> Column:
    """Signed, relative to the exact value."""
    return F.try_divide(estimate - exact, exact)


def relative_bound(bound: Column, exact: Column) -> Column:
    return F.try_divide(bound, F.abs(exact))


def covered(lower: Column, upper: Column, exact: Column) -> Column:
    return (lower <= exact) & (exact <= upper)


def input_ratio(draws: DataFrame, segments: DataFrame) -> DataFrame:
    """(subset_id, segments_read, rows_read, input_ratio): rows of the distinct drawn segments over all rows."""
    total = segments.agg(F.sum("rows").alias("all_rows"))
    read = draws.select("subset_id", "seg_id").distinct().join(segments, "seg_id").groupBy("subset_id").agg(F.count("*").alias("segments_read"), F.sum("rows").alias("rows_read"))
    return read.crossJoin(F.broadcast(total)).select("subset_id", "segments_read", "rows_read", (F.col("rows_read") / F.col("all_rows")).alias("input_ratio"))


def deviation(got: Column, size: Column, ppm: Column) -> Column:
    """Sampled subset rows, repeats included, against the share asked for, relative to it."""
    want = size.cast("double") * ppm
    return F.try_divide(got.cast("double") * 1_000_000 - want, want)


def quantity_deviation(draws: DataFrame, counts: DataFrame, percent: float) -> DataFrame:
    """(subset_id, deviation) of the subset rows drawn from the share asked for. counts: seg_id, m."""
    size = counts.agg(F.sum("m").alias("size"))
    got = draws.join(counts, "seg_id", "left").groupBy("subset_id").agg(F.sum(F.coalesce("m", F.lit(0))).alias("got"))
    return got.crossJoin(F.broadcast(size)).select("subset_id", deviation(F.col("got"), F.col("size"), F.lit(round(percent * 10_000))).alias("deviation"))


def inclusion_error(estimated: DataFrame, true: DataFrame) -> DataFrame:
    """(mean_rel_error over segments with true q > 0, half_l1): distance of two sets of probabilities."""
    both = estimated.select("seg_id", F.col("q").alias("qe")).join(true.select("seg_id", F.col("q").alias("qt")), "seg_id", "full")
    e, t = F.coalesce("qe", F.lit(0.0)), F.coalesce("qt", F.lit(0.0))
    return both.agg(F.avg(F.when(t > 0, F.abs(e - t) / t)).alias("mean_rel_error"), (F.sum(F.abs(e - t)) / 2).alias("half_l1"))


def half_mass_share(occ: DataFrame, n_segments: int) -> DataFrame:
    """(column, value, segments, share): the fewest segments that hold half of a value's rows, over all segments.

    Segments of equal counts are counted first, so the running sums of a value have at most one row a distinct count,
    never more than a segment has rows.
    """
    levels = occ.groupBy("column", "value", "occ").agg(F.count("*").alias("k"))
    by = Window.partitionBy("column", "value")
    mass = F.col("occ") * F.col("k")
    levels = levels.withColumn("before", F.sum(mass).over(by.orderBy(F.desc("occ"))) - mass).withColumn("total", F.sum(mass).over(by))
    # of a level's segments those count whose preceding sum is below half
    taken = F.least(F.col("k"), F.expr("(total - 2 * before + 2 * occ - 1) div (2 * occ)"))
    return levels.where("2 * before < total").groupBy("column", "value").agg(F.sum(taken).alias("segments")).withColumn("share", F.col("segments") / n_segments)


def width_ratio(a: Column, b: Column) -> Column:
    return F.try_divide(a, b)


def timed(make: Callable[[], DataFrame]) -> tuple[DataFrame, float]:
    """The collected result as a DataFrame's rows and the wall-clock seconds."""
    began = time.time()
    df = make()
    rows = df.collect()
    return df.sparkSession.createDataFrame(rows, df.schema), time.time() - began


def footprint(spark, path: str) -> int:
    """Bytes of the files below a path."""
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


def _nodes(plan) -> list:
    """All operators of an executed plan, through adaptive stages."""
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        return _nodes(plan.executedPlan())
    if kind.endswith("QueryStageExec"):
        return _nodes(plan.plan())
    below = plan.children()
    return [plan, *(n for i in range(below.size()) for n in _nodes(below.apply(i)))]


def scan_metrics(df: DataFrame) -> list[tuple[int, int, int, int]]:
    """Runs ``df``; (rows, files, bytes of those files, directories) that each of its file scans read."""
    df._jdf.queryExecution().executedPlan()
    df.collect()
    out = []
    for node in _nodes(df._jdf.queryExecution().executedPlan()):
        if node.getClass().getSimpleName() == "FileSourceScanExec":
            of = node.metrics()
            out.append(tuple(int(of.apply(k).value()) if of.contains(k) else 0 for k in ("numOutputRows", "numFiles", "filesSize", "numPartitions")))
    return out
