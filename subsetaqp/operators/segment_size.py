"""The segment-size advisor: linear cost, design effect, and the size that costs least at a fixed variance."""

from __future__ import annotations

from math import inf, sqrt

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sample_cost(m: float, size: float, c1: float, c2: float) -> float:
    """Reading m segments: a fixed cost each and a cost for each row."""
    return m * c1 + m * size * c2


def design_effect(size: float, rho: float) -> float:
    return 1 + (size - 1) * rho


def cluster_variance(rows: float, s2: float, m: float, size: float, rho: float) -> float:
    return rows * rows * s2 * design_effect(size, rho) / (m * size)


def cost_at_variance(size: float, rho: float, c1: float, c2: float, rows: float, s2: float, variance: float) -> float:
    m = rows * rows * s2 * design_effect(size, rho) / (variance * size)
    return sample_cost(m, size, c1, c2)


def optimal_segment_size(c1_over_c2: float, rho: float) -> float:
    """Grows without limit for rho = 0 and is one row for rho = 1."""
    return inf if rho <= 0 else max(1.0, sqrt(c1_over_c2 * (1 - rho) / rho))


def cost_ratio(record_bytes: float, seek_read: float = 1e5, storage_factor: float = 100, combine: str = "multiply") -> float:
    base = seek_read / record_bytes
    return base * storage_factor if combine == "multiply" else base + storage_factor


def segment_size_table(records: DataFrame, rhos: tuple[float, ...] = (0.01, 0.5)) -> DataFrame:
    """(source, record_bytes, rho, best_size) of records (source, b): the best sizes at the mean bytes of a source's records, rounded down."""
    mean = records.groupBy("source").agg(F.expr("sum(b) div count(*)").alias("record_bytes"))
    rows = mean.withColumn("rho", F.explode(F.array(*map(F.lit, rhos))))
    best = F.sqrt(cost_ratio(F.col("record_bytes")) * (1 - F.col("rho")) / F.col("rho"))
    return rows.select("source", "record_bytes", "rho", F.greatest(F.lit(1.0), F.round(best)).alias("best_size"))


def homogeneity(df: DataFrame, measure: str, segments: list[int] | None = None) -> DataFrame:
    """Intraclass correlation of the measure within segments, by one-way analysis of variance, at least 0."""
    rows = df.where(F.col("seg_id").isin(segments)) if segments else df
    x = F.col(measure).cast("double")
    per = rows.groupBy("seg_id").agg(F.count(x).alias("n"), F.sum(x).alias("s"), F.sum(x * x).alias("q"))
    tot = per.agg(F.count("*").alias("k"), F.sum("n").alias("n"), F.sum("s").alias("s"), F.sum("q").alias("q"), F.sum(F.col("s") * F.col("s") / F.col("n")).alias("b"))
    msb = (F.col("b") - F.col("s") * F.col("s") / F.col("n")) / (F.col("k") - 1)
    msw = (F.col("q") - F.col("b")) / (F.col("n") - F.col("k"))
    size = F.col("n") / F.col("k")
    return tot.select(F.col("k").alias("segments"), F.greatest((msb - msw) / (msb + (size - 1) * msw), F.lit(0.0)).alias("rho"))
