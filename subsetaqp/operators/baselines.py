"""What the method is compared with: exact runs, equal-probability block sampling, cached offline samples, online row samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.workspace import written
from .draws import uniform52
from .estimators import _bounded, segment_totals
from .layout import Segmented, drawn_rows


def exact(rows: DataFrame, condition: Column, measure: Column) -> DataFrame:
    return rows.where(condition).agg(F.coalesce(F.sum(measure), F.lit(0)).alias("total"), F.count("*").alias("n"))


def epb_segments(segments: DataFrame, n: int, seed: str = "0") -> DataFrame:
    """n segments without replacement, each equally likely: those of the smallest md5 numbers."""
    return segments.select("seg_id", uniform52(seed, F.col("seg_id")).alias("u")).orderBy("u", "seg_id").limit(n).select("seg_id")


def epb_estimate(rows: DataFrame | Segmented, segments: DataFrame, condition: Column, measure: Column, percent: int, seed: str = "0", confidence: float = 0.99, fpc: bool = True, scaling: str = "expansion") -> DataFrame:
    """SUM by equal-probability sampling of ``percent`` of the segments: G * mean, variance G (G - n) s^2 / n.

    ``fpc=False`` leaves the finite correction out (G^2 s^2 / n), so that a full read still has a bound;
    ``scaling="ratio"`` divides the sampled sum by the sampling ratio.
    """
    g = segments.count()
    n = max(2, -(-g * percent // 100))
    chosen = written(epb_segments(segments, n, seed), "chosen")
    totals = segment_totals(drawn_rows(rows, chosen), condition, {"y": measure})
    each = chosen.join(totals, "seg_id", "left").select(F.coalesce("y", F.lit(0)).cast("double").alias("y"), F.coalesce("m", F.lit(0)).alias("m"))
    spread = F.var_samp("y") * (g * (g - n) if fpc else g * g) / n
    estimate = F.avg("y") * g if scaling == "expansion" else F.sum("y") * 100 / percent
    stats = each.agg(F.count("*").alias("draws"), estimate.alias("estimate"), spread.alias("variance"), F.sum("m").alias("subset_rows")).withColumn("subset_id", F.lit(0))
    return _bounded(stats, confidence)


def uniform_sample(rows: DataFrame, key: Column, n: int, seed: str = "u") -> DataFrame:
    """Cached offline uniform sample: the n rows of the smallest md5 numbers, with weight rows / n."""
    total = rows.count()
    kept = rows.withColumn("_u", uniform52(seed, key)).orderBy("_u", key).limit(n).drop("_u")
    return kept.withColumn("weight", F.lit(total / min(n, total) if total else 0.0)).withColumn("stratum_rows", F.lit(total)).withColumn("kept", F.lit(min(n, total)))


def stratified_sample(rows: DataFrame, stratum: str, key: Column, cap: int, seed: str = "u") -> DataFrame:
    """Cached offline stratified sample in one pass: at most ``cap`` rows a stratum, with weight stratum rows / kept.

    Rows far beyond the cap are dropped by hash before the exact ranking, so a large stratum does not meet in one task
    whole. The threshold is at twice the cap's share; where a stratum is left with fewer rows than its sample takes, the
    threshold is raised, to all rows in the end. NULL is a stratum of its own.
    """
    sizes = written(rows.groupBy(F.col(stratum).alias("_s")).agg(F.count("*").alias("stratum_rows")).withColumn("kept", F.least(F.col("stratum_rows"), F.lit(cap))), "strata")
    marked = rows.join(sizes, F.col(stratum).eqNullSafe(F.col("_s"))).drop("_s").withColumn("_u", uniform52(seed, key))
    for room in (1, 8, None):
        share = F.lit(1.0) if room is None else F.least(F.lit(1.0), room * F.lit(2.0 * cap + 200) / F.col("stratum_rows"))
        near = marked.where(F.col("_u") < share * float(2**52))
        if room is None or near.groupBy(stratum).agg(F.count("*").alias("n"), F.first("kept").alias("kept")).agg(F.sum((F.col("n") >= F.col("kept")).cast("int")).alias("full")).first().full == sizes.count():
            break
    w = Window.partitionBy(stratum).orderBy("_u", key)
    out = near.withColumn("_k", F.row_number().over(w)).where(F.col("_k") <= cap).drop("_k", "_u")
    return out.withColumn("weight", F.col("stratum_rows") / F.col("kept"))


def stratified_sample_by_scans(rows: DataFrame, stratum: str, key: Column, cap: int, seed: str = "u") -> DataFrame:
    """The same sample by one scan a stratum, as the compared system builds it; the strata are listed on the driver."""
    out = None
    for v in sorted((r[0] for r in rows.select(stratum).distinct().collect()), key=lambda v: (v is None, v)):
        own = uniform_sample(rows.where(F.col(stratum).eqNullSafe(F.lit(v))), key, cap, seed)
        out = own if out is None else out.unionByName(own)
    return out


def offline_estimate(sample: DataFrame, condition: Column, measure: Column, stratum: str | None = None, confidence: float = 0.99) -> DataFrame:
    """SUM over a cached sample: kept rows times their weight; variance N^2 (1 - k/N) s^2 / k within each stratum."""
    keys = [stratum] if stratum else []
    value = F.when(condition, measure).otherwise(F.lit(0)).cast("double")
    n, k = F.first("stratum_rows").cast("double"), F.first("kept").cast("double")
    per = sample.groupBy(*keys).agg((F.avg(value) * n).alias("part"), (n * n * (1 - k / n) * F.var_samp(value) / k).alias("v"), F.count("*").alias("rows"), F.count(F.when(condition, 1)).alias("hits"))
    stats = per.agg(F.sum("part").alias("estimate"), F.sum("v").alias("variance"), F.sum("rows").alias("draws"), F.sum("hits").alias("subset_rows")).withColumn("subset_id", F.lit(0))
    return _bounded(stats, confidence)


def uniform_online(rows: DataFrame, key: Column, percent: int, seed: str = "o") -> DataFrame:
    """A Bernoulli sample of rows drawn at query time by a full scan; md5 makes it reproducible."""
    return rows.where(uniform52(seed, key) < percent * 2**52 // 100).withColumn("weight", F.lit(100.0 / percent))


def stratified_online(rows: DataFrame, stratum: str, key: Column, percents: dict[str, int], seed: str = "o") -> DataFrame:
    """Bernoulli rates by stratum, at query time."""
    rate = F.lit(0)
    for v, p in percents.items():
        rate = F.when(F.col(stratum) == v, F.lit(p)).otherwise(rate)
    return rows.withColumn("_p", rate).where((F.col("_p") > 0) & (uniform52(seed, key) < F.expr(f"cast(_p as bigint) * {2**52} div 100"))).withColumn("weight", 100.0 / F.col("_p")).drop("_p")
