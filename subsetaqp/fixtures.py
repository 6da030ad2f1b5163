"""Layouts of the given tables with controlled storage skew, in Spark and as SQL text for the comparison engine.

A layout has seg_id and canonical integer or string columns. Built once a session and folder, then read from the work folder.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.layout import Segmented, global_rank, segment_by_key, with_block, write_segmented
from .operators.occurrence_map import build_map, read_map, save_map
from .sources.workspace import fresh, table

SIZE = 500
#: Rows a segment of the review layouts and of the events, and segments a directory of the stored layouts.
REVIEW_SIZE, EVENT_SIZE, BLOCK = 20, 100, 16
#: Stand-ins for the ship modes, by l_linenumber from 1. Fixed values.
SHIP_MODES = ("AIR", "FOB", "MAIL", "RAIL", "REG AIR", "SHIP", "TRUCK")
TOTAL_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
MAP_COLUMNS = {"L": ["ship_mode", "disc", "tax", "returnflag", "linestatus"], "R": ["source", "lang", "quality", "toxic"], "D": ["c1", "c2", "c3", "c4", "c5"], "E": ["event_type"]}

_made: dict[tuple, object] = {}


def kept(spark: SparkSession, key: tuple, make, write) -> tuple[str, object]:
    """(path, schema) of the table of ``key`` in the work folder; made at its first use in a session."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _made:
        path = fresh(spark, "layout")
        df = make()
        write(df, path)
        _made[key] = (path, df.schema)
    return _made[key]


def once(spark: SparkSession, key: tuple, make) -> DataFrame:
    path, schema = kept(spark, key, make, lambda df, at: df.write.parquet(at))
    return spark.read.schema(schema).parquet(path)


def segment_size(name: str) -> int:
    return EVENT_SIZE if name == "E" else REVIEW_SIZE if name[0] == "R" else SIZE


def _lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    cents = lambda c: F.round(F.col(c) * 100).cast("bigint")
    modes = F.element_at(F.array(*map(F.lit, SHIP_MODES)), F.col("l_linenumber"))
    return table(spark, sf_dir, "lineitem").select(
        *TOTAL_ORDER, "l_shipdate", F.year("l_shipdate").alias("ship_year"), modes.alias("ship_mode"), cents("l_discount").alias("disc"), cents("l_tax").alias("tax"), F.col("l_returnflag").alias("returnflag"),
        F.col("l_linestatus").alias("linestatus"), cents("l_extendedprice").alias("price_c"), F.col("l_quantity").cast("bigint").alias("qty"),
    )


def power_law(df: DataFrame, target: Column, order: list[str]) -> DataFrame:
    """Adds pos and ord: rows of the target crowd towards the front as a cube, the others are spread evenly."""
    df = df.withColumn("is_target", F.coalesce(target, F.lit(False)).cast("int"))
    sizes = df.groupBy().agg(F.count("*").alias("n"), F.sum("is_target").alias("m")).first()
    n, m = sizes["n"], sizes["m"] or 0
    hot = global_rank(df.where("is_target = 1"), order, "r").withColumn("pos", F.expr(f"((((r * r) div {max(m, 1)}) * r div {max(m, 1)}) * {n}) div {max(m, 1)}"))
    rest = global_rank(df.where("is_target = 0"), order, "r").withColumn("pos", F.expr(f"(r * {n}) div {max(n - m, 1)}"))
    return global_rank(hot.unionByName(rest), ["pos", "is_target", "r"], "ord")


def layout(spark: SparkSession, sf_dir: str, name: str, size: int | None = None) -> DataFrame:
    """L1 even, L2 clustered by ship date, L3 power-law MAIL, R1 even documents, R3 power-law French, D dependent, E events."""

    def ordered() -> DataFrame:
        if name == "L1":
            return global_rank(_lineitem(spark, sf_dir), TOTAL_ORDER)
        if name == "L2":
            return global_rank(_lineitem(spark, sf_dir), ["l_shipdate", *TOTAL_ORDER])
        if name == "L3":
            return power_law(_lineitem(spark, sf_dir), F.col("ship_mode") == "MAIL", TOTAL_ORDER)
        if name in ("R1", "R3"):
            docs = table(spark, sf_dir, "documents", ["doc_id", "lang", "source", "n_chars"]).join(table(spark, sf_dir, "labels"), "doc_id", "left")
            return docs.withColumn("ord", F.col("doc_id") + 1) if name == "R1" else power_law(docs, F.col("lang") == "fr", ["doc_id"])
        if name == "D":
            shifted = F.expr("case when (l_partkey * 31 + l_suppkey * 17 + l_linenumber) % 10 < 7 then (disc + 3) % 11 else (disc + 1 + l_suppkey % 9) % 11 end")
            rows = _lineitem(spark, sf_dir).select(*TOTAL_ORDER, F.col("returnflag").alias("c1"), F.col("linestatus").alias("c2"), F.col("tax").alias("c3"), F.col("disc").alias("c4"), shifted.alias("c5"), "price_c")
            return power_law(rows, F.col("c4") == 5, TOTAL_ORDER)
        events = table(spark, sf_dir, "events", ["event_id", "event_type", "user_id", "value"])
        return events.withColumn("ord", F.col("event_id") + 1)

    base = once(spark, (sf_dir, name), ordered)
    return segment_by_key(base.withColumn("_o", F.col("ord") - 1), "_o", size or segment_size(name)).drop("_o")


def stored(spark: SparkSession, sf_dir: str, name: str, size: int | None = None) -> Segmented:
    """The layout as stored segments: one row group a segment, a directory for every few."""
    size = size or segment_size(name)
    path, schema = kept(spark, (sf_dir, name, size, "stored"), lambda: with_block(layout(spark, sf_dir, name, size), BLOCK), lambda df, at: write_segmented(df.drop("seg_block"), at, BLOCK, size))
    key = (spark.sparkContext.applicationId, path)
    if key not in _made:
        _made[key] = Segmented(spark, path, BLOCK, schema)
    return _made[key]


def occurrence(spark: SparkSession, sf_dir: str, name: str, size: int | None = None) -> DataFrame:
    """The layout's occurrence map, saved once by column."""
    size = size or segment_size(name)
    path, _ = kept(spark, (sf_dir, name, size, "map"), lambda: build_map(layout(spark, sf_dir, name, size), MAP_COLUMNS[name[0]]), save_map)
    return read_map(spark, path)


def segments(spark: SparkSession, sf_dir: str, name: str, size: int | None = None) -> DataFrame:
    size = size or segment_size(name)
    return once(spark, (sf_dir, name, size, "segments"), lambda: layout(spark, sf_dir, name, size).groupBy("seg_id").agg(F.count("*").alias("rows")))


# ---------------------------------------------------------------- the same layouts as SQL

_LINE = """lineitem0 as (select l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate, year(l_shipdate)::integer as ship_year,
  (['AIR','FOB','MAIL','RAIL','REG AIR','SHIP','TRUCK'])[l_linenumber] as ship_mode, round(l_discount * 100)::bigint as disc, round(l_tax * 100)::bigint as tax,
  l_returnflag as returnflag, l_linestatus as linestatus, round(l_extendedprice * 100)::bigint as price_c, l_quantity::bigint as qty from lineitem)"""
_ORDER = ", ".join(TOTAL_ORDER)


def _power_sql(source: str, target: str, order: str) -> str:
    return f"""pl0 as (select *, coalesce(({target})::integer, 0) as is_target from {source}),
pl1 as (select *, row_number() over (partition by is_target order by {order}) as r, count(*) over () as n, count(*) over (partition by is_target) as m from pl0),
pl2 as (select *, case when is_target = 1 then ((((r * r) // m) * r // m) * n) // m else (r * n) // m end as pos from pl1),
pl3 as (select *, row_number() over (order by pos, is_target, r) as ord from pl2)"""


def layout_sql(name: str, size: int | None = None) -> str:
    """CTEs that end in ``fx``, the layout."""
    if name == "L1":
        body, last = f"{_LINE}, lay as (select *, row_number() over (order by {_ORDER}) as ord from lineitem0)", "lay"
    elif name == "L2":
        body, last = f"{_LINE}, lay as (select *, row_number() over (order by l_shipdate, {_ORDER}) as ord from lineitem0)", "lay"
    elif name == "L3":
        body, last = f"{_LINE}, {_power_sql('lineitem0', "ship_mode = 'MAIL'", _ORDER)}", "pl3"
    elif name in ("R1", "R3"):
        docs = "docs0 as (select d.doc_id, lang, source, n_chars, quality, toxic from documents d left join labels l on d.doc_id = l.doc_id)"
        body, last = (f"{docs}, lay as (select *, doc_id + 1 as ord from docs0)", "lay") if name == "R1" else (f"{docs}, {_power_sql('docs0', "lang = 'fr'", 'doc_id')}", "pl3")
    elif name == "D":
        five = "case when (l_partkey * 31 + l_suppkey * 17 + l_linenumber) % 10 < 7 then (disc + 3) % 11 else (disc + 1 + l_suppkey % 9) % 11 end"
        body, last = f"{_LINE}, dep0 as (select {_ORDER}, returnflag as c1, linestatus as c2, tax as c3, disc as c4, {five} as c5, price_c from lineitem0), {_power_sql('dep0', 'c4 = 5', _ORDER)}", "pl3"
    else:
        body, last = "lay as (select event_id, event_type, user_id, value, event_id + 1 as ord from events)", "lay"
    return f"{body}, fx as (select *, (ord - 1) // {size or segment_size(name)} as seg_id from {last})"
