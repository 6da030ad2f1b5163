"""Selection probability of every segment for a conjunction, from single-column counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .occurrence_map import lookup


def _slices(occ: DataFrame, predicates: list[tuple[str, str]]) -> DataFrame:
    return lookup(occ, predicates)


def with_q(weights: DataFrame) -> DataFrame:
    """Adds q = weight / sum(weight); the sum is one row."""
    total = weights.agg(F.sum("weight").alias("w_total"))
    return weights.crossJoin(F.broadcast(total)).withColumn("q", F.col("weight").cast("double") / F.col("w_total").cast("double"))


def single(occ: DataFrame, column: str, value: str) -> DataFrame:
    """One predicate: the stored count is exact."""
    return with_q(lookup(occ, [(column, value)]).select("seg_id", F.col("occ").alias("weight")))


def independent(occ: DataFrame, predicates: list[tuple[str, str]], segments: DataFrame | None = None) -> DataFrame:
    """Product of the per-column counts; a segment lacking a value has no weight. Integer products stay integers.

    With ``segments`` (seg_id, rows) the product of fractions times the segment's rows, for unequal segments.
    """
    n = len(predicates)
    # one pivot per segment: a shuffle of the slices, no join
    factors = [F.max(F.when(F.col("column") == c, F.col("occ"))).alias(f"c{i}") for i, (c, _) in enumerate(predicates)]
    wide = _slices(occ, predicates).groupBy("seg_id").agg(*factors, F.count("*").alias("k")).where(F.col("k") == n)
    product = F.lit(1).cast("decimal(38,0)")
    for i in range(n):
        product = (product * F.col(f"c{i}").cast("decimal(18,0)")).cast("decimal(38,0)")
    out = wide.select("seg_id", product.alias("weight"))
    if segments is not None:
        out = out.join(segments, "seg_id").select("seg_id", (F.col("weight").cast("double") / F.pow("rows", F.lit(float(n - 1)))).alias("weight"))
    return with_q(out)


def dependent(occ: DataFrame, predicates: list[tuple[str, str]], among: list[str], reference: bool = False) -> DataFrame:
    """The declared dependent columns enter by the geometric mean of their counts, the others by the product.

    ``reference`` takes every count relative to the first segment that holds all values; it cancels on normalising.
    """
    n = len(predicates)
    rows = _slices(occ, predicates)
    count = F.col("occ").cast("double")
    if reference:
        first = rows.groupBy("seg_id").agg(F.count("*").alias("k")).where(F.col("k") == n).agg(F.min("seg_id").alias("seg_id"))
        base = rows.join(F.broadcast(first), "seg_id").select("column", F.col("occ").alias("base"))
        rows = rows.join(F.broadcast(base), "column")
        count = count / F.col("base")
    inside = F.col("column").isin(among)
    logs = [F.avg(F.when(inside, F.log(count))).alias("a"), F.sum(F.when(~inside, F.log(count))).alias("b"), F.count("*").alias("k")]
    return with_q(rows.groupBy("seg_id").agg(*logs).where(F.col("k") == n).select("seg_id", F.exp(F.coalesce("a", F.lit(0.0)) + F.coalesce("b", F.lit(0.0))).alias("weight")))


def with_even(incl: DataFrame, segments: DataFrame, average: float) -> DataFrame:
    """A conjunct known only by its average is a constant factor; alone it gives every segment the same weight."""
    out = segments.join(incl.select("seg_id", "weight"), "seg_id", "left").select("seg_id", (F.coalesce(F.col("weight").cast("double"), F.lit(1.0)) * average).alias("weight"))
    return with_q(out)


def true_inclusion(df: DataFrame, condition) -> DataFrame:
    """From the counts of the whole conjunction, by a scan of the base rows."""
    return with_q(df.where(condition).groupBy("seg_id").agg(F.count("*").alias("weight")))


def ideal_inclusion(df: DataFrame, condition, measure: str) -> DataFrame:
    """In proportion to the subtotals themselves, which nobody knows beforehand: zero variance."""
    return with_q(df.where(condition).groupBy("seg_id").agg(F.sum(measure).alias("weight")))


def equal_inclusion(segments: DataFrame) -> DataFrame:
    return with_q(segments.select("seg_id", F.lit(1).alias("weight")))


def in_list(occ: DataFrame, column: str, values: list[str]) -> DataFrame:
    """IN list or range on one column: disjoint values, so counts add up exactly."""
    return with_q(occ.where((F.col("column") == column) & F.col("value").isin(values)).groupBy("seg_id").agg(F.sum("occ").alias("weight")))


def negated(occ: DataFrame, segments: DataFrame, column: str, value: str) -> DataFrame:
    """NOT: the segment's rows minus the count."""
    own = lookup(occ, [(column, value)]).select("seg_id", "occ")
    out = segments.join(own, "seg_id", "left").select("seg_id", (F.col("rows") - F.coalesce("occ", F.lit(0))).alias("weight"))
    return with_q(out.where("weight > 0"))


def either(occ: DataFrame, segments: DataFrame, predicates: list[tuple[str, str]]) -> DataFrame:
    """OR across columns: rows * (1 - product(1 - fraction))."""
    misses = _slices(occ, predicates).join(segments, "seg_id").groupBy("seg_id", "rows").agg(F.collect_list(1 - F.col("occ").cast("double") / F.col("rows")).alias("m"))
    weight = F.col("rows") * (1 - F.aggregate("m", F.lit(1.0), lambda a, x: a * x))
    return with_q(misses.select("seg_id", weight.alias("weight")))


def population(occ: DataFrame, predicates: list[tuple[str, str]], segments: DataFrame, selectivity: float = 1.0) -> DataFrame:
    """Expected size of the subset: the sum of rows times the product of fractions, times a stated selectivity of what is not mapped.

    Without one, a COUNT over a few draws gives the size of a subset with unmapped columns.
    """
    return independent(occ, predicates, segments).agg((F.sum("weight") * selectivity).alias("expected_rows"))


def dependence_score(df: DataFrame, a: str, b: str, segments: list[int] | None = None) -> DataFrame:
    """Cramer's V of two columns, on a few segments if given."""
    rows = df.where(F.col("seg_id").isin(segments)) if segments else df
    cells = rows.groupBy(a, b).agg(F.count("*").alias("n"))
    by_a, by_b = cells.groupBy(a).agg(F.sum("n").alias("na")), cells.groupBy(b).agg(F.sum("n").alias("nb"))
    total = cells.agg(F.sum("n").alias("nn"))
    sizes = by_a.agg(F.count("*").alias("ka")).crossJoin(by_b.agg(F.count("*").alias("kb"))).crossJoin(total)
    term = F.col("n").cast("double") * F.col("n") / (F.col("na").cast("double") * F.col("nb"))
    phi = cells.join(by_a, a).join(by_b, b).agg((F.sum(term) - 1).alias("phi2"))
    return phi.crossJoin(sizes).select(F.sqrt(F.col("phi2") / (F.least("ka", "kb") - 1)).alias("cramers_v"))
