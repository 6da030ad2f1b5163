"""Approximate queries over the layouts as cases, run by the method or a baseline, with the same case as SQL."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import fixtures
from .functions.quantiles import t_values
from .operators import baselines, draws, estimators, inclusion, metrics

CONFIDENCE = 0.99
_T_SQL_ROWS = 1000
#: Draws of a set that the SQL twins list; more than any share of the given tables takes.
_DRAWS_SQL = 20_000


@dataclass(frozen=True)
class Case:
    """One approximate query: what to estimate, over which conjunction of a layout, from what share of the subset."""

    label: str
    where: tuple[tuple[str, object], ...]
    layout: str = "L3"
    agg: str = "SUM"
    measure: str = "price_c"
    percent: int = 10
    seed: str = "7"
    size: int | None = None
    mapped: tuple[str, ...] = field(default=())  # columns whose counts set the weights; all of the conjunction if empty
    scale: float = 100.0

    @property
    def weighted(self) -> list[tuple[str, str]]:
        return [(c, str(v)) for c, v in self.where if not self.mapped or c in self.mapped]

    def condition(self) -> Column:
        return reduce(lambda a, b: a & b, [F.col(c) == F.lit(v) for c, v in self.where])

    def sql_condition(self) -> str:
        return " and ".join(f"{c} = '{v}'" if isinstance(v, str) else f"{c} = {v}" for c, v in self.where)

    def value(self) -> Column:
        return F.expr(self.measure)


MAIL = (("ship_mode", "MAIL"),)


def _sets(cases: list[Case]) -> dict[tuple, str]:
    """A name for every distinct set of weights; cases of one set are prefixes of the same draws."""
    return {w: f"w{i}" for i, w in enumerate(dict.fromkeys(tuple(c.weighted) for c in cases))}


def _targets(cases: list[Case]) -> dict[tuple, str]:
    """A name for every distinct conjunction and measure."""
    return {w: f"t{i}" for i, w in enumerate(dict.fromkeys((c.where, c.measure) for c in cases))}


def included(spark: SparkSession, sf_dir: str, cases: list[Case]) -> DataFrame:
    """(subset_id, seg_id, weight) of all cases of one layout."""
    occ = fixtures.occurrence(spark, sf_dir, cases[0].layout, cases[0].size)
    parts = [inclusion.independent(occ, c.weighted).select(F.lit(c.label).alias("subset_id"), "seg_id", "weight") for c in cases]
    return reduce(DataFrame.union, parts)


def drawn_for(spark: SparkSession, sf_dir: str, cases: list[Case], sizing: str = "sequential") -> DataFrame:
    """Written draws of all cases of one layout and seed."""
    occ, sets = fixtures.occurrence(spark, sf_dir, cases[0].layout, cases[0].size), _sets(cases)
    parts = [inclusion.independent(occ, list(w)).select(F.lit(name).alias("subset_id"), "seg_id", "weight") for w, name in sets.items()]
    shares = spark.createDataFrame([(c.label, sets[tuple(c.weighted)], round(c.percent * draws.PPM / 100)) for c in cases], "subset_id string, set_id string, ppm long")
    return draws.draw_shares(reduce(DataFrame.union, parts), shares, cases[0].seed, sizing)


def _sums(rows: DataFrame, cases: list[Case], keys: list[str]) -> DataFrame:
    """(keys, target, m, y): matching rows and their sum for every target, by one aggregate with a condition a target."""
    targets = {(c.where, c.measure): c for c in cases}
    names = _targets(cases)
    aggs = []
    for t, c in targets.items():
        aggs += [F.count(F.when(c.condition(), 1)).alias(f"m_{names[t]}"), F.sum(F.when(c.condition(), c.value())).alias(f"y_{names[t]}")]
    wide = rows.groupBy(*keys).agg(*aggs)
    pairs = F.array(*[F.struct(F.lit(n).alias("target"), F.col(f"m_{n}").alias("m"), F.col(f"y_{n}").alias("y")) for n in names.values()])
    return wide.select(*keys, F.explode(pairs).alias("p")).select(*keys, "p.*").where("m > 0")


def _expanded(spark: SparkSession, sf_dir: str, cases: list[Case], drawn: DataFrame) -> DataFrame:
    """One row a draw with z; only drawn segments are read."""
    one, names = cases[0], _targets(cases)
    totals = _sums(fixtures.stored(spark, sf_dir, one.layout, one.size).read(drawn), cases, ["seg_id"])
    of = spark.createDataFrame([(c.label, names[c.where, c.measure]) for c in cases], "subset_id string, target string")
    return estimators.expanded(drawn, totals.join(F.broadcast(of), "target").drop("target"), ["y"])


def _raw(spark: SparkSession, sf_dir: str, cases: list[Case], sizing: str = "sequential") -> tuple[DataFrame, DataFrame]:
    """(estimates in full precision, z) of cases that share layout, seed and aggregate."""
    one = cases[0]
    drawn = drawn_for(spark, sf_dir, cases, sizing)
    z = _expanded(spark, sf_dir, cases, drawn)
    if one.agg == "SUM":
        out = estimators.estimate_sum(z, "y", CONFIDENCE)
    elif one.agg == "COUNT":
        out = estimators.estimate_count(z, CONFIDENCE)
    elif one.agg == "AVG_KNOWN":
        sizes = included(spark, sf_dir, cases).groupBy("subset_id").agg(F.sum("weight").cast("double").alias("size"))
        out = estimators.estimate_avg_known(z, "y", sizes, CONFIDENCE)
    else:  # AVG and PROPORTION by the ratio form
        out = estimators.estimate_ratio(z, "y", "m", CONFIDENCE)
    return out.join(metrics.input_ratio(drawn, fixtures.segments(spark, sf_dir, one.layout, one.size)), "subset_id"), z


def estimated(spark: SparkSession, sf_dir: str, cases: list[Case], sizing: str = "sequential") -> DataFrame:
    """(subset_id, draws, estimate, bound, segments_read, input_ratio) of cases that share layout, seed and aggregate."""
    return shown(_raw(spark, sf_dir, cases, sizing)[0], cases[0])


def truths(spark: SparkSession, sf_dir: str, cases: list[Case]) -> DataFrame:
    """(subset_id, exact, size) by a scan of the layout: for measures only, no estimate needs it."""
    one, names = cases[0], _targets(cases)
    of = spark.createDataFrame([(c.label, names[c.where, c.measure]) for c in cases], "subset_id string, target string")
    sums = _sums(fixtures.stored(spark, sf_dir, one.layout, one.size).rows, cases, [])
    exact = {"SUM": F.col("y").cast("double"), "COUNT": F.col("m").cast("double")}.get(one.agg, F.col("y") / F.col("m"))
    return of.join(sums, "target", "left").select("subset_id", exact.alias("exact"), F.coalesce("m", F.lit(0)).alias("size"))


def _with_measures(out: DataFrame, got: DataFrame, cases: list[Case], spark: SparkSession, sf_dir: str) -> DataFrame:
    """Adds exact, actual error, relative bound and the deviation of the sampled quantity; got (subset_id, got) are sampled subset rows."""
    ppm = spark.createDataFrame([(c.label, round(c.percent * draws.PPM / 100)) for c in cases], "subset_id string, ppm long")
    out = out.join(got, "subset_id").join(truths(spark, sf_dir, cases), "subset_id").join(ppm, "subset_id")
    out = out.withColumn("actual_error", metrics.actual_error(F.col("estimate"), F.col("exact"))).withColumn("relative_bound", metrics.relative_bound(F.col("bound"), F.col("exact")))
    return out.withColumn("deviation", metrics.deviation(F.col("got"), F.col("size"), F.col("ppm")))


def measured(spark: SparkSession, sf_dir: str, cases: list[Case]) -> DataFrame:
    """Estimates with exact value, actual error, relative bound, input ratio and deviation of the sampled quantity."""
    out, z = _raw(spark, sf_dir, cases)
    got = z.groupBy("subset_id").agg(F.sum("m").alias("got"))
    return shown(_with_measures(out, got, cases, spark, sf_dir), cases[0])


def measured_curve(spark: SparkSession, sf_dir: str, cases: list[Case]) -> DataFrame:
    """Cases of several layouts, sizes and aggregates: one job for each of them."""
    groups: dict[tuple, list[Case]] = {}
    for c in cases:
        groups.setdefault((c.layout, c.size, c.agg, c.seed, c.scale), []).append(c)
    return reduce(DataFrame.unionByName, [measured(spark, sf_dir, own) for own in groups.values()])


#: Columns of the measures, with the digits that engines are compared at.
MEASURES = {"actual_error": 6, "relative_bound": 6, "deviation": 6}


def shown(out: DataFrame, case: Case) -> DataFrame:
    """Scaled and rounded for comparison across engines."""
    by = case.scale if case.agg != "COUNT" else 1.0
    digits = 2 if case.agg in ("SUM", "COUNT") else 6
    amounts = [F.round(F.col(c) / by, digits).alias(c) for c in ("estimate", "bound", "exact") if c in out.columns]
    return out.select("subset_id", "draws", *amounts, "segments_read", F.round("input_ratio", 6).alias("input_ratio"), *[F.round(c, d).alias(c) for c, d in MEASURES.items() if c in out.columns])


def t_sql() -> str:
    return "tq(df, t) as (values " + ", ".join(f"({k}, {t}::double)" for k, t in t_values(_T_SQL_ROWS, CONFIDENCE)) + ")"


_MEASURE_SQL = """round({exact} / {by}, {digits}) as exact, round(({estimate} - {exact}) / {exact}, 6) as actual_error, round({bound} / abs({exact}), 6) as relative_bound,
  round(({got}::double * 1000000 - {size}::double * {ppm}) / ({size}::double * {ppm}), 6) as deviation"""


def estimated_sql(cases: list[Case], measures: bool = False) -> str:
    """The cases share layout, size, seed, aggregate and scale; shares may differ."""
    one = cases[0]
    by = one.scale if one.agg != "COUNT" else 1.0
    digits = 2 if one.agg in ("SUM", "COUNT") else 6
    sets, targets = _sets(cases), _targets(cases)
    weights, totals = [], []
    for w, name in sets.items():
        counts = ", ".join(f"count(*) filter (where {k}::varchar = '{v}') as c{i}" for i, (k, v) in enumerate(w))
        product = " * ".join(f"c{i}" for i in range(len(w)))
        weights.append(f"select '{name}' as set_id, seg_id, ({product})::hugeint as weight from (select seg_id, {counts} from fx group by seg_id) where {product} > 0")
    for (where, measure), name in targets.items():
        c = next(x for x in cases if (x.where, x.measure) == (where, measure))
        totals.append(f"select '{name}' as target, seg_id, count(*) as m, sum({measure}) as y from fx where {c.sql_condition()} group by seg_id")
    listed = ", ".join(f"('{c.label}', '{sets[tuple(c.weighted)]}', '{targets[c.where, c.measure]}', {round(c.percent * draws.PPM / 100)})" for c in cases)
    z = "coalesce({0}, 0)::double * w_total::double / weight::double"
    if one.agg in ("SUM", "COUNT", "AVG_KNOWN"):
        c = "zm" if one.agg == "COUNT" else "zy"
        stats = f"st as (select subset_id, count(*) as draws, avg({c}) as estimate, var_samp({c}) / count(*) as variance, max(w_total)::double as size, sum(coalesce(m, 0)) as got from z group by subset_id)"
    else:
        stats = """mean as (select subset_id, avg(zy) as my, avg(zm) as mm, count(*) as draws from z group by subset_id),
st as (select z.subset_id, max(draws) as draws, max(my) / max(mm) as estimate,
  case when max(draws) > 1 then sum((zy - my / mm * zm) * (zy - my / mm * zm)) / (max(draws) * (max(draws) - 1) * max(mm) * max(mm)) end as variance, 1.0 as size, sum(coalesce(m, 0)) as got from z join mean on z.subset_id = mean.subset_id group by z.subset_id)"""
    over = "st.size" if one.agg == "AVG_KNOWN" else "1.0"
    exact = {"SUM": "sy::double", "COUNT": "sm::double"}.get(one.agg, "(sy::double / sm::double)")
    more = ", " + _MEASURE_SQL.format(exact=exact, by=by, digits=digits, estimate=f"st.estimate / {over}", bound=f"(t * sqrt(variance) / {over})", got="got", size="sm", ppm="ppm") if measures else ""
    return f"""with {fixtures.layout_sql(one.layout, one.size)}, {t_sql()}, listed(subset_id, set_id, target, ppm) as (values {listed}),
w as ({' union all '.join(weights)}),
cum as materialized (select *, sum(weight) over (partition by set_id order by seg_id) as high, sum(weight) over (partition by set_id) as w_total from w),
tot as (select set_id, max(w_total) as w_total from cum group by set_id),
k as (select set_id, w_total, i as draw_no, (('0x' || substr(md5('{one.seed}:' || i), 1, 13))::bigint)::hugeint % w_total as r from tot, range({_DRAWS_SQL}) t(i)),
d0 as (select k.set_id, k.draw_no, cum.seg_id, cum.weight, k.w_total from k join cum on k.set_id = cum.set_id and k.r >= cum.high - cum.weight and k.r < cum.high),
d1 as materialized (select *, coalesce(sum(weight) over (partition by set_id order by draw_no rows between unbounded preceding and 1 preceding), 0) as before from d0),
d as materialized (select listed.subset_id, target, draw_no, seg_id, weight, w_total from d1 join listed on d1.set_id = listed.set_id where before * {draws.PPM} < w_total * ppm or draw_no < 2),
y as materialized ({' union all '.join(totals)}),
z as materialized (select d.*, m, {z.format('m')} as zm, {z.format('y')} as zy from d left join y on d.target = y.target and d.seg_id = y.seg_id),
{stats},
ex as (select target, sum(y) as sy, sum(m) as sm from y group by target),
seg as (select seg_id, count(*) as rows from fx group by seg_id),
rd as (select subset_id, count(*) as segments_read, sum(rows) as rows_read from (select distinct subset_id, seg_id from d) x join seg on x.seg_id = seg.seg_id group by subset_id)
select st.subset_id, st.draws, round(st.estimate / {over} / {by}, {digits}) as estimate, round(t * sqrt(variance) / {over} / {by}, {digits}) as bound,
  segments_read, round(rows_read::double / (select sum(rows) from seg), 6) as input_ratio{more}
from st join rd on st.subset_id = rd.subset_id join listed on st.subset_id = listed.subset_id left join ex on listed.target = ex.target left join tq on least(st.draws - 1, {_T_SQL_ROWS}) = tq.df"""


def measured_curve_sql(cases: list[Case]) -> str:
    groups: dict[tuple, list[Case]] = {}
    for c in cases:
        groups.setdefault((c.layout, c.size, c.agg, c.seed, c.scale), []).append(c)
    return " union all by name ".join(f"(select * from ({estimated_sql(own, True)}))" for own in groups.values())


# ---------------------------------------------------------------- equal-probability blocks and offline samples as cases


def _epb(spark: SparkSession, sf_dir: str, case: Case, fpc: bool, scaling: str) -> DataFrame:
    rows, segs = fixtures.stored(spark, sf_dir, case.layout, case.size), fixtures.segments(spark, sf_dir, case.layout, case.size)
    out = baselines.epb_estimate(rows, segs, case.condition(), case.value(), case.percent, case.seed, CONFIDENCE, fpc, scaling)
    whole = segs.agg(F.count("*").alias("g"))
    return out.crossJoin(F.broadcast(whole)).withColumn("subset_id", F.lit(case.label)).withColumn("segments_read", F.col("draws")).withColumn("input_ratio", F.col("draws") / F.col("g"))


def epb(spark: SparkSession, sf_dir: str, case: Case, fpc: bool = True, scaling: str = "expansion") -> DataFrame:
    return shown(_epb(spark, sf_dir, case, fpc, scaling), case)


def _measured_all(parts: list[DataFrame], cases: list[Case], spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw estimates of cases of one layout and size, with their measures; the exact values take one scan."""
    out = reduce(DataFrame.unionByName, parts)
    return shown(_with_measures(out.drop("subset_rows"), out.select("subset_id", F.col("subset_rows").alias("got")), cases, spark, sf_dir), cases[0])


def epb_measured(spark: SparkSession, sf_dir: str, cases: list[Case], fpc: bool = True) -> DataFrame:
    return _measured_all([_epb(spark, sf_dir, c, fpc, "expansion") for c in cases], cases, spark, sf_dir)


def epb_sql(case: Case, fpc: bool = True, scaling: str = "expansion", measures: bool = False) -> str:
    n = f"greatest(2, (g * {case.percent} + 99) // 100)"
    estimate = "avg(y) * max(g)" if scaling == "expansion" else f"sum(y) * 100 / {case.percent}"
    spread = "var_samp(y) * (max(g) * (max(g) - count(*))) / count(*)" if fpc else "var_samp(y) * (max(g) * max(g)) / count(*)"
    more = ", " + _MEASURE_SQL.format(exact="sy", by=case.scale, digits=2, estimate="estimate", bound="(t * sqrt(variance))", got="got", size="sm", ppm=round(case.percent * draws.PPM / 100)) if measures else ""
    return f"""with {fixtures.layout_sql(case.layout, case.size)}, {t_sql()},
s as (select seg_id, coalesce(sum({case.measure}) filter (where {case.sql_condition()}), 0)::double as y, count(*) filter (where {case.sql_condition()}) as m, count(*) over () as g from fx group by seg_id),
o as (select *, row_number() over (order by ('0x' || substr(md5('{case.seed}:' || seg_id), 1, 13))::bigint, seg_id) as k from s),
c as (select * from o where k <= {n}), ex as (select sum(y) as sy, sum(m) as sm from s),
st as (select count(*) as draws, {estimate} as estimate, {spread} as variance, max(g) as g, sum(m) as got from c)
select '{case.label}' as subset_id, draws, round(estimate / {case.scale}, 2) as estimate, round(t * sqrt(variance) / {case.scale}, 2) as bound,
  draws as segments_read, round(draws::double / g, 6) as input_ratio{more}
from st cross join ex left join tq on least(draws - 1, {_T_SQL_ROWS}) = tq.df"""


def _row_key(layout: str) -> str:
    return "doc_id" if layout[0] == "R" else "ord"


def _offline(spark: SparkSession, sf_dir: str, case: Case, kind: str, cap: int) -> DataFrame:
    rows, key = fixtures.layout(spark, sf_dir, case.layout, case.size), F.col(_row_key(case.layout))
    stratum = case.where[0][0]
    name = ("uniform",) if kind == "uniform" else ("stratified", stratum)
    make = (lambda: baselines.uniform_sample(rows, key, cap)) if kind == "uniform" else (lambda: baselines.stratified_sample(rows, stratum, key, cap))
    sample = fixtures.once(spark, (sf_dir, case.layout, *name, cap), make)
    if kind == "stratified":
        sample = sample.where(F.col(stratum) == case.where[0][1])
    out = baselines.offline_estimate(sample, case.condition(), case.value(), stratum if kind == "stratified" else None, CONFIDENCE)
    n = fixtures.segments(spark, sf_dir, case.layout, case.size).agg(F.sum("rows").alias("n"))
    return out.crossJoin(F.broadcast(n)).withColumn("subset_id", F.lit(case.label)).withColumn("segments_read", F.lit(0).cast("bigint")).withColumn("input_ratio", F.col("draws") / F.col("n"))


def offline(spark: SparkSession, sf_dir: str, case: Case, kind: str, cap: int) -> DataFrame:
    """kind: uniform or stratified by the first column of the conjunction; at a conjunction only that stratum is read."""
    return shown(_offline(spark, sf_dir, case, kind, cap), case)


def offline_measured(spark: SparkSession, sf_dir: str, cases: list[tuple[Case, str, int]]) -> DataFrame:
    return _measured_all([_offline(spark, sf_dir, *x) for x in cases], [c for c, *_ in cases], spark, sf_dir)


def offline_sql(case: Case, kind: str, cap: int, measures: bool = False) -> str:
    stratum, value = case.where[0]
    key = _row_key(case.layout)
    part = f"partition by {stratum}" if kind == "stratified" else ""
    only = f"where {stratum} = '{value}'" if kind == "stratified" else ""
    more = ", " + _MEASURE_SQL.format(exact="sy", by=case.scale, digits=2, estimate="estimate", bound="(t * sqrt(variance))", got="got", size="sm", ppm=round(case.percent * draws.PPM / 100)) if measures else ""
    return f"""with {fixtures.layout_sql(case.layout, case.size)}, {t_sql()},
o as (select *, row_number() over ({part} order by ('0x' || substr(md5('u:' || {key}), 1, 13))::bigint, {key}) as rk, count(*) over ({part}) as n_all from fx),
c as (select *, least(n_all, {cap}) as kept, case when {case.sql_condition()} then {case.measure} else 0 end::double as v, case when {case.sql_condition()} then 1 else 0 end as hit from o where rk <= {cap}),
ex as (select sum({case.measure})::double as sy, count(*) as sm from fx where {case.sql_condition()}),
st as (select count(*) as draws, avg(v) * max(n_all)::double as estimate, max(n_all)::double * max(n_all)::double * (1 - max(kept)::double / max(n_all)::double) * var_samp(v) / max(kept)::double as variance, sum(hit) as got from c {only})
select '{case.label}' as subset_id, draws, round(estimate / {case.scale}, 2) as estimate, round(t * sqrt(variance) / {case.scale}, 2) as bound,
  0::bigint as segments_read, round(draws::double / (select count(*) from fx), 6) as input_ratio{more}
from st cross join ex left join tq on least(draws - 1, {_T_SQL_ROWS}) = tq.df"""


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """SUM over five ship modes of the power-law layout at a tenth of each subset: estimate, bound and exact value."""
    return measured(spark, sf_dir, [Case(m, (("ship_mode", m),)) for m in ("AIR", "MAIL", "RAIL", "SHIP", "TRUCK")])
