"""The occurrence map: for every listed column and value, the count of matching rows in each segment.

Long form ``(column, value, seg_id, occ)``; values are strings in one canonical spelling, NULL is a value of its own.
"""

from __future__ import annotations

import re
from functools import reduce
from urllib.parse import unquote

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.quantiles import chi2_quantile
from .layout import BLOCK_OF, with_block


def build_map(df: DataFrame, columns: list[str], strategy: str = "unpivot") -> DataFrame:
    """Counts of all columns in one scan. A segment sits in one or two partitions, so partial sums shrink before the shuffle."""
    if strategy == "grouping_sets":
        sets = ", ".join(f"(seg_id, {c})" for c in columns)
        bits = " ".join(f"when grouping({c}) = 0 then '{c}'" for c in columns)
        value = " ".join(f"when grouping({c}) = 0 then cast({c} as string)" for c in columns)
        return df.sparkSession.sql(f"select case {bits} end as column, case {value} end as value, seg_id, count(*) as occ from {{df}} group by grouping sets ({sets})", df=df)
    pairs = F.array(*[F.struct(F.lit(c).alias("column"), F.col(c).cast("string").alias("value")) for c in columns])
    return df.select("seg_id", F.explode(pairs).alias("p")).groupBy("p.column", "p.value", "seg_id").agg(F.count("*").alias("occ")).select("column", "value", "seg_id", "occ")


def save_map(occ: DataFrame, path: str) -> None:
    """By column directory, sorted by value and segment, so a lookup reads few row groups."""
    occ.repartition("column", F.expr(f"seg_id div {BLOCK_OF}")).sortWithinPartitions("column", "value", "seg_id").write.partitionBy("column").parquet(path)


def read_map(spark, path: str) -> DataFrame:
    """The saved map; a lookup's column becomes a partition filter, its value reaches the row groups."""
    return spark.read.schema("value string, seg_id long, occ long, column string").parquet(path).select("column", "value", "seg_id", "occ")


def mapped_columns(occ: DataFrame) -> set[str]:
    """The columns that the map covers: names of directories of a saved map, without reading it."""
    named = {unquote(m[1]) for f in occ.inputFiles() if (m := re.search(r"/column=([^/]+)/", f))}
    return named or {r[0] for r in occ.select("column").distinct().collect()}


def map_index(occ: DataFrame) -> DataFrame:
    return occ.groupBy("column", "value").agg(F.sum("occ").alias("total"), F.count("*").alias("n_segments"), F.max("occ").alias("max_occ"))


def pack_map(occ: DataFrame, block_of: int = BLOCK_OF) -> DataFrame:
    """One row a value and block of segments: a map from segment to count. No row holds more than ``block_of`` entries."""
    entries = F.map_from_entries(F.sort_array(F.collect_list(F.struct("seg_id", "occ"))))
    return with_block(occ, block_of).groupBy("column", "value", "seg_block").agg(entries.alias("counts"))


def unpack_map(packed: DataFrame) -> DataFrame:
    return packed.select("column", "value", F.explode("counts").alias("seg_id", "occ"))


def lookup(occ: DataFrame, predicates: list[tuple[str, str]]) -> DataFrame:
    """The slices of a conjunction; filters on the column directory and the value reach the scan."""
    return occ.where(reduce(lambda a, b: a | b, [(F.col("column") == c) & (F.col("value").isNull() if v is None else F.col("value") == v) for c, v in predicates]))


def cache_hot(occ: DataFrame, top: int) -> DataFrame:
    """The slices of the ``top`` values with the most rows, kept in memory."""
    hot = map_index(occ).orderBy(F.desc("total"), "column", "value").limit(top).select("column", "value")
    return occ.join(F.broadcast(hot), ["column", "value"], "left_semi").cache()


def append_map(occ: DataFrame, new_rows: DataFrame, columns: list[str]) -> DataFrame:
    """The map after an append of rows whose segments come after all others; only the new rows are scanned."""
    return occ.unionByName(build_map(new_rows, columns))


def refill_tail(occ: DataFrame, tail_rows: DataFrame, tail_segment: int, columns: list[str]) -> DataFrame:
    """The map with the counts of one short segment taken anew."""
    return occ.where(F.col("seg_id") != tail_segment).unionByName(build_map(tail_rows.where(F.col("seg_id") == tail_segment), columns))


def evenness_test(occ: DataFrame, segments: DataFrame, alpha: float = 0.05) -> DataFrame:
    """(column, value, chi2, df, critical, is_even) against counts in proportion to segment rows.

    sum(occ^2 / expected) - total counts absent segments as zero without listing them.
    """
    n, rows = segments.agg(F.count("*"), F.sum("rows")).first()
    total = map_index(occ).select("column", F.col("value").alias("value"), "total")
    same = (F.col("o.column") == F.col("t.column")) & F.col("o.value").eqNullSafe(F.col("t.value"))
    each = occ.alias("o").join(total.alias("t"), same).join(segments.alias("s"), F.col("o.seg_id") == F.col("s.seg_id"))
    term = F.col("o.occ").cast("double") * F.col("o.occ") * rows / (F.col("t.total").cast("double") * F.col("s.rows"))
    stat = each.groupBy(F.col("o.column").alias("column"), F.col("o.value").alias("value")).agg((F.sum(term) - F.first("t.total")).alias("chi2"))
    limit = chi2_quantile(n - 1, 1 - alpha) if n > 1 else 0.0
    return stat.select("column", "value", "chi2", F.lit(n - 1).alias("df"), F.lit(limit).alias("critical"), (F.col("chi2") <= limit).alias("is_even"))


def compact_map(occ: DataFrame, tests: DataFrame, n_segments: int) -> tuple[DataFrame, DataFrame]:
    """(entries of unevenly stored values, one average for each evenly stored value)."""
    even = tests.where("is_even").select("column", "value")
    averages = map_index(occ).join(even, ["column", "value"], "left_semi").select("column", "value", (F.col("total") / n_segments).alias("avg_occ"), "total")
    return occ.join(even, ["column", "value"], "left_anti"), averages


def subset_census(df: DataFrame, columns: list[str]) -> DataFrame:
    """(grouping_id, subsets): how many subsets every column set has, against the linear number of single values."""
    return df.cube(*columns).agg(F.grouping_id().alias("gid")).groupBy("gid").agg(F.count("*").alias("subsets"))


def map_cost(values: int, segments: int, entry_bytes: int = 16, key_bytes: int = 32, load: float = 1.0) -> float:
    """Modelled bytes: entries, value index and segment references over the hash load factor."""
    return (values * segments * entry_bytes + values * key_bytes + segments * entry_bytes) / load
