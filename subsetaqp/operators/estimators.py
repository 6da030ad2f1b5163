"""Closed-form estimates with Student-t bounds from drawn segments, and the bootstrap for other statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.quantiles import t_quantile, t_table

#: Degrees of freedom in the broadcast t table; larger numbers of draws use the last.
T_ROWS = 1000


def segment_totals(rows: DataFrame, condition: Column, measures: dict[str, Column], keys: list[str] | None = None) -> DataFrame:
    """(keys, seg_id, m and one sum per measure) of the matching rows; partial sums shrink before the shuffle."""
    return rows.where(condition).groupBy(*(keys or []), "seg_id").agg(F.count("*").alias("m"), *[F.sum(x).alias(k) for k, x in measures.items()])


def expanded(draws: DataFrame, totals: DataFrame, measures: list[str]) -> DataFrame:
    """One row a draw with z = subtotal / q for every measure and for the count; a segment without match counts as zero."""
    rows = draws.join(totals, ["subset_id", "seg_id"] if "subset_id" in totals.columns else "seg_id", "left")
    scale = F.col("w_total").cast("double")
    z = [(F.coalesce(F.col(c), F.lit(0)).cast("double") * scale / F.col("weight").cast("double")).alias(f"z_{c}") for c in ("m", *measures)]
    return rows.select("subset_id", "draw_no", "seg_id", F.coalesce("m", F.lit(0)).alias("m"), *z)


def _bounded(stats: DataFrame, confidence: float) -> DataFrame:
    """Adds bound, lower and upper to (subset_id, draws, estimate, variance)."""
    t = t_table(stats.sparkSession, T_ROWS, confidence)
    out = stats.join(F.broadcast(t), F.least(F.col("draws") - 1, F.lit(T_ROWS)) == F.col("df"), "left")
    bound = F.col("t") * F.sqrt("variance")
    return out.withColumn("std_err", F.sqrt("variance")).withColumn("bound", bound).withColumn("lower", F.col("estimate") - bound).withColumn("upper", F.col("estimate") + bound).drop("df", "t", "variance")


def estimate_sum(z: DataFrame, measure: str, confidence: float = 0.99) -> DataFrame:
    """Mean over the draws of subtotal / probability, with its variance: the sample variance over the number of draws."""
    c = f"z_{measure}"
    return _bounded(z.groupBy("subset_id").agg(F.count("*").alias("draws"), F.avg(c).alias("estimate"), (F.var_samp(c) / F.count("*")).alias("variance")), confidence)


def estimate_count(z: DataFrame, confidence: float = 0.99) -> DataFrame:
    return estimate_sum(z, "m", confidence)


def estimate_avg_known(z: DataFrame, measure: str, sizes: DataFrame, confidence: float = 0.99) -> DataFrame:
    """SUM over a known subset size: sizes (subset_id, size), exact for one predicate."""
    out = estimate_sum(z, measure, confidence).join(sizes, "subset_id")
    return out.select("subset_id", "draws", *[(F.col(c) / F.col("size")).alias(c) for c in ("estimate", "std_err", "bound", "lower", "upper")])


def estimate_ratio(z: DataFrame, measure: str, over: str = "m", confidence: float = 0.99) -> DataFrame:
    """SUM over SUM (AVG if over the count), its variance by linearised residuals."""
    a, b = f"z_{measure}", f"z_{over}"
    means = z.groupBy("subset_id").agg(F.avg(a).alias("mean_a"), F.avg(b).alias("mean_b"), F.count("*").alias("draws"))
    each = z.join(means, "subset_id").withColumn("e", F.col(a) - F.try_divide("mean_a", "mean_b") * F.col(b))
    spread = F.sum(F.col("e") * F.col("e")) / (F.first("draws") * (F.first("draws") - 1) * F.first("mean_b") * F.first("mean_b"))
    return _bounded(each.groupBy("subset_id").agg(F.first("draws").alias("draws"), F.try_divide(F.first("mean_a"), F.first("mean_b")).alias("estimate"), F.try_divide(spread, F.lit(1.0)).alias("variance")), confidence)


def estimate_grouped(draws: DataFrame, totals: DataFrame, keys: list[str], measure: str, confidence: float = 0.99, over: str | None = None) -> DataFrame:
    """(subset_id, keys, draws, estimate, ...) for every key seen in a drawn segment, from the same draws.

    SUM (COUNT with measure ``m``), or SUM over SUM with ``over`` (AVG and PROPORTION over ``m``). A key absent from a
    drawn segment counts as zero there; such draws enter by their number, not as rows, so nothing is expanded.
    """
    scale = F.col("w_total").cast("double") / F.col("weight").cast("double")
    n = draws.groupBy("subset_id").agg(F.count("*").alias("draws"))
    z = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("double") * scale
    rows = draws.join(totals, "seg_id").select("subset_id", *keys, z(measure).alias("a"), z(over).alias("b") if over else F.lit(0.0).alias("b"))
    sums = rows.groupBy("subset_id", *keys).agg(F.sum("a").alias("sum_a"), F.sum("b").alias("sum_b"), F.count("*").alias("present")).join(n, "subset_id")
    named = sums.select(F.col("subset_id").alias("_s"), *[F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)], "sum_a", "sum_b", "present", "draws")
    same = F.col("subset_id") == F.col("_s")
    for i, k in enumerate(keys):
        same = same & F.col(k).eqNullSafe(F.col(f"_k{i}"))
    both = rows.join(named, same)
    d = F.col("draws")
    if over:
        e = F.col("a") - F.try_divide("sum_a", "sum_b") * F.col("b")
        estimate, rest = F.try_divide(F.first("sum_a"), F.first("sum_b")), F.lit(0.0)
        by = F.first(d) * (F.first(d) - 1) * F.pow(F.first("sum_b") / F.first(d), F.lit(2.0))
    else:
        e = F.col("a") - F.col("sum_a") / d
        estimate, rest = F.first(F.col("sum_a") / d), F.first((d - F.col("present")) * F.pow(F.col("sum_a") / d, F.lit(2.0)))
        by = F.first(d) * (F.first(d) - 1)
    stats = both.groupBy("subset_id", *keys).agg(F.first(d).alias("draws"), estimate.alias("estimate"), F.try_divide(F.sum(e * e) + rest, by).alias("variance"))
    return _bounded(stats, confidence)


class ApproxJob:
    """A statistic given by what it sums in a segment and how the draws' sums combine; any columns expressions will do."""

    def __init__(self, measures: dict[str, Column], combine: Column):
        self.measures, self.combine = measures, combine

    def run(self, rows: DataFrame, draws: DataFrame, condition: Column) -> DataFrame:
        """(subset_id, value): ``combine`` over the means of z for each measure, named as the measures."""
        z = expanded(draws, segment_totals(rows, condition, self.measures), list(self.measures))
        means = z.groupBy("subset_id").agg(*[F.avg(f"z_{c}").alias(c) for c in ("m", *self.measures)])
        return means.select("subset_id", self.combine.alias("value"))


# ---------------------------------------------------------------- bootstrap

def poisson_limits(most: int = 8) -> list[int]:
    """Cumulative Poisson(1) probabilities times 2^52: a draw below entry k has a weight of k at most."""
    from math import exp, factorial

    total, out = 0.0, []
    for k in range(most):
        total += exp(-1.0) / factorial(k)
        out.append(round(total * 2**52))
    return out


def replicate_weight(seed: str, replicate: Column, draw_no: Column) -> Column:
    """Poisson(1) weight of a draw in a replicate, from md5."""
    from .draws import uniform52

    u = uniform52(F.concat_ws(":", F.lit(seed), replicate.cast("string")), draw_no)
    out = F.lit(8)
    for k, limit in reversed(list(enumerate(poisson_limits()))):
        out = F.when(u < limit, F.lit(k)).otherwise(out)
    return out


def moments(rows: DataFrame, draws: DataFrame, condition: Column, x: Column, y: Column) -> DataFrame:
    """Per draw the expanded n, sx, sy, sxx, sxy, syy: all that a ratio, slope or correlation needs."""
    sums = {"sx": x, "sy": y, "sxx": x * x, "sxy": x * y, "syy": y * y}
    return expanded(draws, segment_totals(rows, condition, sums), list(sums))


def _slope() -> Column:
    n, sx, sy, sxx, sxy = (F.col(c) for c in ("n", "sx", "sy", "sxx", "sxy"))
    return (n * sxy - sx * sy) / (n * sxx - sx * sx)


STATISTICS = {
    "ratio": lambda: F.col("sy") / F.col("sx"),
    "slope": _slope,
    "intercept": lambda: (F.col("sy") - _slope() * F.col("sx")) / F.col("n"),
    "corr": lambda: (F.col("n") * F.col("sxy") - F.col("sx") * F.col("sy")) / F.sqrt((F.col("n") * F.col("sxx") - F.col("sx") * F.col("sx")) * (F.col("n") * F.col("syy") - F.col("sy") * F.col("sy"))),
}


def bootstrap(table: DataFrame, statistic: str, replicates: int = 500, seed: str = "b", confidence: float = 0.99, interval: str = "percentile") -> DataFrame:
    """(subset_id, estimate, std_err, lower, upper): the draws resampled; no rows are read again.

    ``table`` has one row a draw (``moments``); the product with the replicates is draws x replicates small rows.
    """
    names = {"z_m": "n", "z_sx": "sx", "z_sy": "sy", "z_sxx": "sxx", "z_sxy": "sxy", "z_syy": "syy"}
    point = table.groupBy("subset_id").agg(*[F.sum(k).alias(v) for k, v in names.items()]).select("subset_id", STATISTICS[statistic]().alias("estimate"))
    reps = table.withColumn("replicate", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(replicates - 1).cast("long"))))
    reps = reps.withColumn("u", replicate_weight(seed, F.col("replicate"), F.col("draw_no"))).where("u > 0")
    each = reps.groupBy("subset_id", "replicate").agg(*[F.sum(F.col(k) * F.col("u")).alias(v) for k, v in names.items()]).select("subset_id", STATISTICS[statistic]().alias("theta"))
    a = (1 - confidence) / 2
    out = each.groupBy("subset_id").agg(F.stddev_samp("theta").alias("std_err"), F.percentile("theta", F.lit(a)).alias("lower"), F.percentile("theta", F.lit(1 - a)).alias("upper")).join(point, "subset_id")
    if interval == "normal":
        q = t_quantile(100_000, confidence)
        out = out.withColumn("lower", F.col("estimate") - q * F.col("std_err")).withColumn("upper", F.col("estimate") + q * F.col("std_err"))
    return out.select("subset_id", "estimate", "std_err", "lower", "upper")


# ---------------------------------------------------------------- error bounds


def draws_for_error(estimates: DataFrame, error: float, confidence: float = 0.99, relative: bool = True) -> int | None:
    """Draws in all that bounds of ``error`` (of the estimates, or absolute) take, from a pilot's estimates (draws, estimate,
    std_err); the most of all rows. None if a bound cannot be reached by draws, as an estimate is zero or unknown."""
    limit = F.lit(error) * (F.abs("estimate") if relative else F.lit(1.0))
    spread = F.col("std_err") * F.sqrt(F.col("draws"))
    row = estimates.agg(F.max(F.when(limit > 0, spread / limit)).alias("r"), F.max("draws").alias("n"), F.max(F.coalesce(~((limit > 0) | (spread == 0)) | spread.isNull(), F.lit(True))).alias("lost")).first()
    if row.n is None or row.lost:
        return None
    need = row.n
    for _ in range(20):
        now = max(2, -int(-((t_quantile(max(1, need - 1), confidence) * (row.r or 0.0)) ** 2) // 1))
        if now == need:
            break
        need = now
    return need
