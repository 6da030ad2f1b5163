"""Drawing segments with replacement, by cumulative weights and reproducible integers.

Draw k of seed s is the first 13 hex digits of md5('s:k'), a number below 2^52 that every engine computes alike; modulo
the sum of integer weights it falls into one segment's cumulative range. All steps take many subsets at once.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from ..sources.workspace import written
from .layout import BLOCK_OF


def uniform52(seed: Column | str, k: Column) -> Column:
    text = F.concat_ws(":", F.lit(seed) if isinstance(seed, str) else seed, k.cast("string"))
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("bigint")


#: Draws in one block of the stop rule's running sums, and in one row of numbers to make.
DRAW_BLOCK, CHUNK = 4096, 65_536
#: Segments and draws that one task may handle, and ranges that ``draw_window`` may broadcast.
FEW = 100_000
#: Shares are exact in millionths.
PPM = 1_000_000


def cumulative(rows: DataFrame, keys: list[str], order: str, value: str, block_of: int | None) -> DataFrame:
    """rows with high, the running sum of ``value`` by the dense number ``order`` within the keys, and w_total, its sum.

    Sums of blocks first, then places inside a block: no window spans all rows of a key. Few rows that are in one task
    anyway need no blocks (None).
    """
    if block_of is None:
        by = Window.partitionBy(*keys)
        return rows.withColumn("high", F.sum(value).over(by.orderBy(order))).withColumn("w_total", F.sum(value).over(by))
    rows = rows.withColumn("_block", F.expr(f"{order} div {block_of}"))
    blocks = rows.groupBy(*keys, "_block").agg(F.sum(value).alias("_w"))
    by = Window.partitionBy(*keys)
    blocks = blocks.select(*keys, "_block", (F.sum("_w").over(by.orderBy("_block")) - F.col("_w")).alias("_before"), F.sum("_w").over(by).alias("w_total"))
    inside = Window.partitionBy(*keys, "_block").orderBy(order)
    high = F.col("_before") + F.sum(value).over(inside)
    return rows.join(blocks, [*keys, "_block"]).withColumn("high", high).drop("_block", "_before")


def prefix_ranges(incl: DataFrame, block_of: int | None = BLOCK_OF) -> DataFrame:
    """incl (subset_id, seg_id, weight) with low and high: the cumulative range [low, high) of each segment."""
    out = cumulative(incl.where("weight > 0"), ["subset_id"], "seg_id", "weight", block_of)
    return out.withColumn("low", F.col("high") - F.col("weight"))


def totals(incl: DataFrame) -> DataFrame:
    return incl.groupBy("subset_id").agg(F.sum("weight").alias("w_total"), F.sum(F.col("weight").cast("double") * F.col("weight")).alias("w_square"), F.count("*").alias("g"))


def draw_many(incl: DataFrame, n: int | DataFrame, seed: str = "0", first: int = 0, buckets: int = 4096, spread: bool = True) -> DataFrame:
    """(subset_id, draw_no, seg_id, weight, w_total): draws first .. first + n - 1 of every subset of ``incl``.

    A range join by buckets of the cumulative scale: a segment is listed in each bucket that its range touches. ``n`` is
    a number for all subsets, or a table (subset_id, first, n). Without ``spread`` all is done where the weights are, one task.
    """
    ranges = prefix_ranges(incl, BLOCK_OF if spread else None).select("subset_id", "seg_id", *[F.col(c).cast("decimal(38,0)").alias(c) for c in ("weight", "low", "high", "w_total")])
    width = F.greatest(F.expr(f"w_total div {buckets}"), F.lit(1))
    listed = ranges.withColumn("width", width).withColumn("bucket", F.explode(F.sequence(F.expr("low div width"), F.expr("(high - 1) div width"))))
    total = totals(incl.where("weight > 0")).select("subset_id", F.col("w_total").cast("decimal(38,0)").alias("_total"))
    if isinstance(n, DataFrame):
        total = total.join(n.select("subset_id", "first", "n"), "subset_id").where("n > 0")
    else:
        total = total.select("*", F.lit(first).cast("long").alias("first"), F.lit(n).cast("long").alias("n")).where("n > 0")
    chunks = total.withColumn("_c", F.explode(F.sequence(F.expr(f"first div {CHUNK}"), F.expr(f"(first + n - 1) div {CHUNK}"))))
    numbers = F.sequence(F.expr(f"greatest(first, _c * {CHUNK})"), F.expr(f"least(first + n, (_c + 1) * {CHUNK}) - 1"))
    points = (chunks.repartition("subset_id", "_c") if spread else chunks).select("subset_id", "_total", F.explode(numbers).alias("draw_no"))
    points = points.withColumn("r", (uniform52(seed, F.col("draw_no")).cast("decimal(38,0)") % F.col("_total")).cast("decimal(38,0)"))
    points = points.withColumn("bucket", F.expr(f"r div greatest(_total div {buckets}, 1)")).drop("_total")
    at = (F.col("r") >= F.col("low")) & (F.col("r") < F.col("high"))
    return points.join(listed, ["subset_id", "bucket"]).where(at).select("subset_id", "draw_no", "seg_id", "weight", "w_total")


def draw_window(incl: DataFrame, n: int, seed: str = "0") -> DataFrame:
    """The same draws for few segments: one window and a broadcast range join; more than ``FEW`` go by buckets."""
    if incl.limit(FEW + 1).count() > FEW:
        return draw_many(incl, n, seed)
    w = Window.partitionBy("subset_id").orderBy("seg_id").rowsBetween(Window.unboundedPreceding, 0)
    ranges = incl.where("weight > 0").withColumn("high", F.sum("weight").over(w)).withColumn("low", F.col("high") - F.col("weight"))
    points = totals(incl).select("subset_id", "w_total", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("draw_no"))
    points = points.withColumn("r", uniform52(seed, F.col("draw_no")) % F.col("w_total"))
    a, b = points.alias("a"), F.broadcast(ranges).alias("b")
    out = a.join(b, F.expr("a.subset_id = b.subset_id and a.r >= b.low and a.r < b.high"))
    return out.select("a.subset_id", "a.draw_no", "b.seg_id", "b.weight", "a.w_total")


def draw_multinomial(incl: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """(seg_id, multiplicity) of n draws of one subset, without a join: each block of segments gets its share of the draws
    by a chain of binomials on the block masses, and splits it locally. Loses the order of the draws."""
    import pyarrow as pa

    rows = incl.select("seg_id", F.expr(f"seg_id div {BLOCK_OF}").alias("block"), F.col("weight").cast("double").alias("weight"))
    masses = sorted((r.block, r.m) for r in rows.groupBy("block").agg(F.sum("weight").alias("m")).toLocalIterator())
    rng = np.random.default_rng(seed)
    counts = rng.multinomial(n, np.array([m for _, m in masses]) / sum(m for _, m in masses)) if masses else []
    share = incl.sparkSession.createDataFrame([(int(b), int(k)) for (b, _), k in zip(masses, counts)], "block long, k long")

    def local(table: pa.Table) -> pa.Table:
        order = np.argsort(table["seg_id"].to_numpy())
        w, ids = table["weight"].to_numpy()[order], table["seg_id"].to_numpy()[order]
        k, block = table["k"][0].as_py(), table["block"][0].as_py()
        got = np.random.default_rng([seed, block]).multinomial(k, w / w.sum())
        return pa.table({"seg_id": ids[got > 0], "multiplicity": got[got > 0].astype(np.int64)})

    return rows.join(F.broadcast(share), "block").groupBy("block").applyInArrow(local, "seg_id long, multiplicity long")


def stop_at_shares(draws: DataFrame, shares: DataFrame, least: int = 2, block_of: int | None = DRAW_BLOCK) -> DataFrame:
    """Keeps draws while the rows drawn before stay below the share of the subset, in units of the weights.

    draws (set_id, ...) and shares (subset_id, set_id, ppm): subsets of one set are prefixes of the same draws. ``crosses``
    marks the draw that reaches the share.
    """
    run = cumulative(draws.withColumn("_w", F.col("weight").cast("decimal(38,0)")).withColumnRenamed("w_total", "_total"), ["set_id"], "draw_no", "_w", block_of)
    before = F.col("high") - F.col("_w")
    below = before * PPM < F.col("_total") * F.col("ppm")
    kept = run.join(shares, "set_id").where(below | (F.col("draw_no") < least))
    crosses = below & (F.col("high") * PPM >= F.col("_total") * F.col("ppm"))
    return kept.select("subset_id", "draw_no", "seg_id", "weight", F.col("_total").alias("w_total"), crosses.alias("crosses"))


def stop_at_ratio(draws: DataFrame, percent: float, least: int = 2) -> DataFrame:
    shares = draws.select("subset_id", F.col("subset_id").alias("set_id"), F.lit(round(percent * PPM / 100)).alias("ppm")).distinct()
    return stop_at_shares(draws.withColumnRenamed("subset_id", "set_id"), shares, least).drop("crosses")


def expected_draws(incl: DataFrame, shares: DataFrame) -> DataFrame:
    """(subset_id, set_id, ppm, n): draws that hold the share on average; the mean weight of a draw is sum(w^2) / sum(w)."""
    w = F.col("w_total").cast("double")
    n = F.greatest(F.lit(2), F.ceil(w * w / F.col("w_square") * F.col("ppm") / PPM)).cast("long")
    return shares.join(totals(incl.where("weight > 0")).withColumnRenamed("subset_id", "set_id"), "set_id").select("subset_id", "set_id", "ppm", n.alias("n"))


def draw_shares(incl: DataFrame, shares: DataFrame, seed: str = "0", sizing: str = "sequential") -> DataFrame:
    """Written draws (subset_id, draw_no, seg_id, weight, w_total) for shares (subset_id, set_id, ppm) of incl (subset_id as set_id).

    ``sequential`` stops at the share; where the draws do not reach it, they are made anew with twice as many until every
    subset does. ``fixed`` takes the expected number, unbiased. The weights are read once. Few weights and draws stay in
    one task, without a shuffle; the draws are the same.
    """
    spark, seen = incl.sparkSession, Observation()
    incl = written(incl.where("weight > 0").observe(seen, F.count(F.lit(1)).alias("n")), "weights")
    small = seen.get["n"] <= FEW
    incl = incl.coalesce(1) if small else incl
    expected = expected_draws(incl, shares)
    if small:  # no more sets than weights; listed, so that nothing is joined or counted again
        listed = expected.collect()
        expected = spark.createDataFrame(listed, expected.schema)
    need = expected.groupBy("set_id").agg(F.max("n").alias("n"), F.max("ppm").alias("ppm"))
    ask = need.select(F.col("set_id").alias("subset_id"), F.lit(0).cast("long").alias("first"), F.col("n") if sizing == "fixed" else (2 * F.col("n") + 16).alias("n"))
    few = small and 2 * sum(r.n for r in listed) <= FEW
    while True:
        drawn = draw_many(incl, ask if few else written(ask, "numbers"), seed, spread=not few).withColumnRenamed("subset_id", "set_id")
        if sizing == "fixed":
            return written(drawn.join(expected, "set_id").where("draw_no < n").select("subset_id", "draw_no", "seg_id", "weight", "w_total"), "draws")
        # the draw that crosses the share is the only one of its subset that does
        crossed = Observation()
        out = stop_at_shares(drawn if few else written(drawn, "drawn"), shares, block_of=None if few else DRAW_BLOCK)
        out = written(out.observe(crossed, F.sum(F.col("crosses").cast("int")).alias("n")).drop("crosses"), "draws")
        if few and (crossed.get["n"] or 0) == len(listed):
            return out
        got = out.groupBy("subset_id").agg(F.sum("weight").alias("w"), F.max("w_total").alias("t")).join(shares, "subset_id")
        short = got.where(F.col("w") * PPM < F.col("t") * F.col("ppm")).select(F.col("set_id").alias("subset_id")).distinct()
        if short.isEmpty():
            return out
        more = short.withColumn("twice", F.lit(2))
        ask = ask.join(more, "subset_id", "left").select("subset_id", "first", (F.col("n") * F.coalesce("twice", F.lit(1))).alias("n"))


def draw_segments(incl: DataFrame, percent: float, seed: str = "0", sizing: str = "sequential") -> DataFrame:
    """Draws for one share of every subset of incl (subset_id, seg_id, weight)."""
    shares = incl.select("subset_id", F.col("subset_id").alias("set_id")).distinct().withColumn("ppm", F.lit(max(1, round(percent * PPM / 100))).cast("long"))
    return draw_shares(incl, shares, seed, sizing)


def multiplicities(draws: DataFrame) -> DataFrame:
    return draws.groupBy("subset_id", "seg_id").agg(F.count("*").alias("multiplicity"), F.first("weight").alias("weight"), F.first("w_total").alias("w_total"))


def plan_splits(segments: DataFrame, locations: DataFrame, size: int) -> DataFrame:
    """(split_id, place, seg_ids): groups of ``size`` drawn segments of one node, then of one rack, then of any place.

    What a rack or the whole cluster still has to group is below ``size`` for each node or rack, whatever was drawn.
    """
    left = segments.select("seg_id").distinct().join(locations, "seg_id")
    out = None
    for level, keys in (("node", ["rack", "node"]), ("rack", ["rack"]), ("any", [])):
        w = Window.partitionBy(*(keys or [F.lit(0)]))
        numbered = left.withColumn("k", F.expr(f"(row_number() over (partition by {', '.join(keys) or '0'} order by seg_id) - 1) div {size}")).withColumn("n", F.count("*").over(w))
        full = F.col("k") < F.expr(f"n div {size}") if level != "any" else F.lit(True)
        place = F.concat_ws("/", F.lit(level), *[F.col(k).cast("string") for k in keys], F.col("k").cast("string"))
        got = numbered.where(full).groupBy(place.alias("split_id")).agg(F.lit(level).alias("place"), F.sort_array(F.collect_list("seg_id")).alias("seg_ids"))
        out = got if out is None else out.union(got)
        left = numbered.where(~full).drop("k", "n")
    return out
