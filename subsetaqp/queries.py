"""queries() and oracle_sql() of the library: one entry a method, variant, baseline, measure or workload."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import fixtures as X
from . import workloads as W
from .operators import baselines, draws, estimators, inclusion, layout, metrics, occurrence_map, segment_size
from .sources.workspace import table, written
from .workloads import MAIL, Case

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def add(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    Q[name] = run
    if sql:
        SQL[name] = re.sub(r"\bcolumn\b", '"column"', sql)  # a reserved word there


def add_cases(name: str, cases: list[Case]) -> None:
    add(name, lambda s, d: W.estimated(s, d, cases), W.estimated_sql(cases))


MODES = ("AIR", "MAIL", "RAIL", "SHIP", "TRUCK")
Q2, Q3 = (*MAIL, ("disc", 5)), (*MAIL, ("disc", 5), ("tax", 2))
FR4, FR5, FR6 = (("lang", "fr"),), (("lang", "fr"), ("quality", 1)), (("lang", "fr"), ("quality", 1), ("toxic", 0))

# segmentation
add("seg_reference", lambda s, d: layout.segment_reference(X.layout(s, d, "L1"), "ord"), f"with {X.layout_sql('L1')} select seg_id, count(*) as rows, min(ord) as first_row, max(ord) as last_row from fx group by seg_id")
add("seg_by_key", lambda s, d: layout.segment_by_key(X.table(s, d, "orders", ["o_orderkey"]), "o_orderkey", 100).groupBy("seg_id").agg(F.count("*").alias("rows")), "select o_orderkey // 100 as seg_id, count(*) as rows from orders group by 1")
add("seg_by_row_index", lambda s, d: layout.segment_by_row_index(X.table(s, d, "orders"), 100).groupBy("seg_id").agg(F.min("o_orderkey").alias("low"), F.max("o_orderkey").alias("high")), "select o_orderkey // 100 as seg_id, min(o_orderkey) as low, max(o_orderkey) as high from orders group by 1")
add("seg_by_order", lambda s, d: X.layout(s, d, "L2").groupBy("seg_id").agg(F.count("*").alias("rows"), F.sum("price_c").alias("price_c")), f"with {X.layout_sql('L2')} select seg_id, count(*) as rows, sum(price_c)::bigint as price_c from fx group by seg_id")
add("seg_blocks", lambda s, d: layout.coarsen(X.layout(s, d, "L3"), 4).groupBy("seg_id").agg(F.count("*").alias("rows")), f"with {X.layout_sql('L3')} select seg_id // 4 as seg_id, count(*) as rows from fx group by 1")


def seg_layout_pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A physical segmented copy, of which three segments are read."""
    from .sources.workspace import fresh

    path = fresh(spark, "segmented")
    layout.write_segmented(X.layout(spark, sf_dir, "L3").select("seg_id", "price_c"), path, 16)
    wanted = spark.createDataFrame([(3,), (40,), (90,)], "seg_id long")
    return layout.read_segments(spark, path, wanted, 16).groupBy("seg_id").agg(F.sum("price_c").alias("price_c"), F.count("*").alias("rows"))


add("seg_layout_pruned", seg_layout_pruned, f"with {X.layout_sql('L3')} select seg_id, sum(price_c)::bigint as price_c, count(*) as rows from fx where seg_id in (3, 40, 90) group by seg_id")

# occurrence map


def occ_sql(name: str, where: str = "true") -> str:
    parts = " union all ".join(f"select '{c}' as column, {c}::varchar as value, seg_id, count(*) as occ from fx where {where} group by {c}, seg_id" for c in X.MAP_COLUMNS[name[0]])
    return f"with {X.layout_sql(name)} {parts}"


add("occ_build", lambda s, d: occurrence_map.build_map(X.layout(s, d, "L3"), X.MAP_COLUMNS["L"]), occ_sql("L3"))
add("occ_build_reviews", lambda s, d: occurrence_map.build_map(X.layout(s, d, "R3"), X.MAP_COLUMNS["R"]), occ_sql("R3"))
add("occ_grouping_sets", lambda s, d: occurrence_map.build_map(X.layout(s, d, "L3"), X.MAP_COLUMNS["L"], "grouping_sets"), occ_sql("L3"))
add("occ_index", lambda s, d: occurrence_map.map_index(X.occurrence(s, d, "L3")), f"with m as ({occ_sql('L3')}) select column, value, sum(occ)::bigint as total, count(*) as n_segments, max(occ) as max_occ from m group by column, value")
add("occ_saved", lambda s, d: X.occurrence(s, d, "L3"), occ_sql("L3"))
add("occ_packed", lambda s, d: occurrence_map.unpack_map(occurrence_map.pack_map(X.occurrence(s, d, "L3"), 16)), occ_sql("L3"))
add("occ_lookup", lambda s, d: occurrence_map.lookup(X.occurrence(s, d, "L3"), [("ship_mode", "MAIL"), ("disc", "5")]), f"select * from ({occ_sql('L3')}) where (column = 'ship_mode' and value = 'MAIL') or (column = 'disc' and value = '5')")
add("occ_hot", lambda s, d: occurrence_map.cache_hot(X.occurrence(s, d, "R3"), 3), f"with m as ({occ_sql('R3')}), h as (select column, value from m group by column, value order by sum(occ) desc, column, value limit 3) select m.* from m join h on m.column = h.column and m.value = h.value")


def occ_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five batches of events, counted one by one."""
    events = X.layout(spark, sf_dir, "E")
    occ = None
    for k in range(5):
        batch = events.where((F.col("event_id") >= 2000 * k) & ((F.col("event_id") < 2000 * (k + 1)) | F.lit(k == 4)))
        occ = occurrence_map.build_map(batch, ["event_type"]) if occ is None else occurrence_map.append_map(occ, batch, ["event_type"])
    return occ


add("occ_append", occ_append, occ_sql("E"))
add("occ_append_tail", lambda s, d: occurrence_map.refill_tail(occurrence_map.build_map(X.layout(s, d, "E").where("event_id < 950 or seg_id <> 9"), ["event_type"]), X.layout(s, d, "E"), 9, ["event_type"]), occ_sql("E"))


def evenness(s, d, name):
    t = occurrence_map.evenness_test(X.occurrence(s, d, name), X.segments(s, d, name))
    return t.select("column", "value", F.round("chi2", 4).alias("chi2"), "df", "is_even")


def evenness_sql(name: str) -> str:
    from .functions.quantiles import chi2_quantile

    limits = ", ".join(f"({k}, {chi2_quantile(k, 0.95)}::double)" for k in range(1, 1300))
    return f"""with {X.layout_sql(name)}, m as (select * from ({occ_sql(name)})), seg as (select seg_id, count(*) as rows from fx group by seg_id),
tot as (select column, value, sum(occ) as total from m group by column, value), n as (select sum(rows) as r, count(*) as g from seg), lim(df, c) as (values {limits})
select m.column, m.value, round(sum(occ::double * occ * r / (total::double * rows)) - max(total), 4) as chi2, max(g) - 1 as df, (sum(occ::double * occ * r / (total::double * rows)) - max(total)) <= max(lim.c) as is_even
from m join tot on m.column = tot.column and m.value is not distinct from tot.value join seg on m.seg_id = seg.seg_id, n join lim on lim.df = g - 1 group by m.column, m.value"""


for name in ("L1", "L2", "L3"):
    add(f"occ_evenness_{name.lower()}", lambda s, d, n=name: evenness(s, d, n), evenness_sql(name))


def occ_compacted(spark: SparkSession, sf_dir: str) -> DataFrame:
    occ, segs = X.occurrence(spark, sf_dir, "L3"), X.segments(spark, sf_dir, "L3")
    tests = occurrence_map.evenness_test(occ, segs)
    sparse, even = occurrence_map.compact_map(occ, tests, segs.count())
    a = sparse.groupBy("column", "value").agg(F.sum("occ").cast("double").alias("total")).withColumn("kept", F.lit("entries"))
    return a.union(even.select("column", "value", F.col("total").cast("double"), F.lit("average")))


add("occ_compacted", occ_compacted, f"select t.column, t.value, total::double as total, case when is_even then 'average' else 'entries' end as kept from ({evenness_sql('L3')}) e join (select column, value, sum(occ) as total from ({occ_sql('L3')}) group by column, value) t on e.column = t.column and e.value is not distinct from t.value")
add("subset_census", lambda s, d: occurrence_map.subset_census(X.layout(s, d, "L1"), ["ship_mode", "disc", "returnflag"]), f"with {X.layout_sql('L1')} select gid, count(*) as subsets from (select grouping(ship_mode, disc, returnflag)::bigint as gid from fx group by cube (ship_mode, disc, returnflag)) group by gid")
def storage_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Modelled bytes of the map of lineitem's ship modes (by line number): of one value, and of all at a load of 0.75."""
    own = table(spark, sf_dir, "lineitem").agg(F.countDistinct("l_linenumber").alias("d"), F.ceil(F.count("*") / X.SIZE).alias("g"))
    return own.select(occurrence_map.map_cost(1, F.col("g")).cast("double").alias("one_value"), F.round(occurrence_map.map_cost(F.col("d"), F.col("g"), load=0.75), 4).alias("ship_modes"))


add("storage_cost", storage_cost, f"select (16.0 * g + 32 + 16.0 * g)::double as one_value, round((d * g * 16 + d * 32 + g * 16) / 0.75::double, 4) as ship_modes from (select count(distinct l_linenumber) as d, (count(*) + {X.SIZE - 1}) // {X.SIZE} as g from lineitem)")

# inclusion probabilities
_r9 = lambda df: df.select("seg_id", F.round("q", 9).alias("q"))


def incl_sql(name: str, where: tuple, mode: str = "independent", among: tuple = ()) -> str:
    counts = ", ".join(f"count(*) filter (where {c}::varchar = '{v}') as c{i}" for i, (c, v) in enumerate(where))
    n = range(len(where))
    if mode == "independent":
        weight = " * ".join(f"c{i}::double" for i in n)
    else:
        inside, rest = [i for i in n if where[i][0] in among], [i for i in n if where[i][0] not in among]
        weight = f"exp(({' + '.join(f'ln(c{i})' for i in inside)}) / {len(inside)} + {' + '.join([f'ln(c{i})' for i in rest]) or '0'})"
    return f"with {X.layout_sql(name)}, c as (select seg_id, {counts} from fx group by seg_id), w as (select seg_id, {weight} as weight from c where {' and '.join(f'c{i} > 0' for i in n)}) select seg_id, round(weight / sum(weight) over (), 9) as q from w"


W3 = (*MAIL, ("disc", 5), ("tax", 2), ("returnflag", "R"))
add("incl_single", lambda s, d: _r9(inclusion.single(X.occurrence(s, d, "L3"), "ship_mode", "MAIL")), incl_sql("L3", MAIL))
for n in (2, 3, 4):
    add(f"incl_indep{n}", lambda s, d, n=n: _r9(inclusion.independent(X.occurrence(s, d, "L3"), [(c, str(v)) for c, v in W3[:n]])), incl_sql("L3", W3[:n]))
C45 = (("c4", 5), ("c5", 8))
add("incl_dep2", lambda s, d: _r9(inclusion.dependent(X.occurrence(s, d, "D"), [("c4", "5"), ("c5", "8")], ["c4", "c5"])), incl_sql("D", C45, "dependent", ("c4", "c5")))
add("incl_dep3", lambda s, d: _r9(inclusion.dependent(X.occurrence(s, d, "D"), [("c4", "5"), ("c5", "8"), ("c1", "R")], ["c4", "c5"])), incl_sql("D", (*C45, ("c1", "R")), "dependent", ("c4", "c5")))
add("incl_dep_ratio", lambda s, d: _r9(inclusion.dependent(X.occurrence(s, d, "D"), [("c4", "5"), ("c5", "8")], ["c4", "c5"], reference=True)), incl_sql("D", C45, "dependent", ("c4", "c5")))
add("incl_true", lambda s, d: _r9(inclusion.true_inclusion(X.layout(s, d, "L3"), Case("q2", Q2).condition())), f"with {X.layout_sql('L3')} select seg_id, round(count(*)::double / sum(count(*)) over (), 9) as q from fx where {Case('q2', Q2).sql_condition()} group by seg_id")
add("incl_ideal", lambda s, d: _r9(inclusion.ideal_inclusion(X.layout(s, d, "L3"), Case("q1", MAIL).condition(), "price_c")), f"with {X.layout_sql('L3')} select seg_id, round(sum(price_c)::double / sum(sum(price_c)) over (), 9) as q from fx where ship_mode = 'MAIL' group by seg_id")
add("incl_equal", lambda s, d: _r9(inclusion.equal_inclusion(X.segments(s, d, "L3"))), f"with {X.layout_sql('L3')} select seg_id, round(1.0::double / count(*) over (), 9) as q from fx group by seg_id")
add("incl_even_factor", lambda s, d: _r9(inclusion.with_even(inclusion.single(X.occurrence(s, d, "L3"), "ship_mode", "MAIL"), X.segments(s, d, "L3").join(X.occurrence(s, d, "L3").where("column = 'ship_mode' and value = 'MAIL'").select("seg_id"), "seg_id", "left_semi"), 45.5)), incl_sql("L3", MAIL))
add("incl_in_list", lambda s, d: _r9(inclusion.in_list(X.occurrence(s, d, "L3"), "disc", ["3", "4", "5"])), f"with {X.layout_sql('L3')} select seg_id, round(count(*)::double / sum(count(*)) over (), 9) as q from fx where disc in (3, 4, 5) group by seg_id")
add("incl_not", lambda s, d: _r9(inclusion.negated(X.occurrence(s, d, "L3"), X.segments(s, d, "L3"), "ship_mode", "MAIL")), f"with {X.layout_sql('L3')} select seg_id, round(count(*)::double / sum(count(*)) over (), 9) as q from fx where ship_mode <> 'MAIL' group by seg_id")
add("incl_or", lambda s, d: _r9(inclusion.either(X.occurrence(s, d, "L3"), X.segments(s, d, "L3"), [("ship_mode", "MAIL"), ("disc", "5")])), f"with {X.layout_sql('L3')}, c as (select seg_id, count(*)::double as n, count(*) filter (where ship_mode = 'MAIL') as a, count(*) filter (where disc = 5) as b from fx group by seg_id), w as (select seg_id, n * (1 - (1 - a / n) * (1 - b / n)) as weight from c where a > 0 or b > 0) select seg_id, round(weight / sum(weight) over (), 9) as q from w")
add("incl_population_selectivity", lambda s, d: inclusion.population(X.occurrence(s, d, "L3"), [("ship_mode", "MAIL")], X.segments(s, d, "L3"), 0.1).select(F.round("expected_rows", 6).alias("expected_rows")), f"with {X.layout_sql('L3')} select round(count(*) * 0.1, 6)::double as expected_rows from fx where ship_mode = 'MAIL'")
add("incl_population", lambda s, d: inclusion.population(X.occurrence(s, d, "L3"), [("ship_mode", "MAIL"), ("disc", "5")], X.segments(s, d, "L3")).select(F.round("expected_rows", 6).alias("expected_rows")), f"with {X.layout_sql('L3')}, c as (select seg_id, count(*)::double as n, count(*) filter (where ship_mode = 'MAIL') as a, count(*) filter (where disc = 5) as b from fx group by seg_id) select round(sum(a * b / n), 6) as expected_rows from c")
add("dependence_score", lambda s, d: inclusion.dependence_score(X.layout(s, d, "D"), "c4", "c5").select(F.round("cramers_v", 6).alias("cramers_v")), f"with {X.layout_sql('D')}, c as (select c4, c5, count(*)::double as n from fx group by all), t as (select *, sum(n) over (partition by c4) as na, sum(n) over (partition by c5) as nb from c) select round(sqrt((sum(n * n / (na * nb)) - 1) / (least(count(distinct c4), count(distinct c5)) - 1)), 6) as cramers_v from t")


#: Conjunctions of 2 to 4 independent columns of both tables, and of 2 to 5 columns with two dependent ones; and what is declared dependent.
R4 = (("lang", "fr"), ("quality", 1), ("toxic", 0), ("source", "src3"))
D5 = (*C45, ("c1", "R"), ("c2", "O"), ("c3", 2))
ERRORS = [("L3", W3[:k], ["ship_mode", "disc"]) for k in (2, 3, 4)] + [("R3", R4[:k], ["lang", "quality"]) for k in (2, 3, 4)] + [("D", D5[:k], ["c4", "c5"]) for k in (2, 3, 4, 5)]


def inclusion_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distance from the true probabilities: both modes on independent (L3, R3) and dependent (D) columns."""
    out = None
    for name, where, among in ERRORS:
        occ, case = X.occurrence(spark, sf_dir, name), Case("", where, name)
        true = inclusion.true_inclusion(X.layout(spark, sf_dir, name), case.condition())
        for mode, incl in (("independent", inclusion.independent(occ, case.weighted)), ("dependent", inclusion.dependent(occ, case.weighted, among))):
            own = metrics.inclusion_error(incl, true).select(F.lit(name).alias("layout"), F.lit(len(where)).alias("predicates"), F.lit(mode).alias("mode"), F.round("mean_rel_error", 6).alias("mean_rel_error"), F.round("half_l1", 6).alias("half_l1"))
            out = own if out is None else out.union(own)
    return out


def _inclusion_error_sql() -> str:
    parts = []
    for name, where, among in ERRORS:
        for mode in ("independent", "dependent"):
            e = incl_sql(name, where, mode, among).replace("round(weight / sum(weight) over (), 9)", "weight / sum(weight) over ()")
            true = f"with {X.layout_sql(name)} select seg_id, count(*)::double / sum(count(*)) over () as q from fx where {Case('', where, name).sql_condition()} group by seg_id"
            parts.append(f"select '{name}' as layout, {len(where)} as predicates, '{mode}' as mode, round(avg(abs(coalesce(e.q, 0) - t.q) / t.q) filter (where t.q > 0), 6) as mean_rel_error, round(sum(abs(coalesce(e.q, 0) - coalesce(t.q, 0))) / 2, 6) as half_l1 from ({e}) e full join ({true}) t on e.seg_id = t.seg_id")
    return " union all ".join(parts)


add("incl_error", inclusion_error, _inclusion_error_sql())
HALF = "with m as ({occ}), g as (select count(distinct seg_id) as g from m), r as (select column, value, occ, sum(occ) over (partition by column, value order by occ desc, seg_id rows unbounded preceding) - occ as before, sum(occ) over (partition by column, value) as total from m) select column, value, count(*) as segments, round(count(*)::double / max(g), 6) as share from r, g where 2 * before < total group by column, value"
for name in ("L2", "L3", "R3"):
    add(f"half_mass_share_{name.lower()}", lambda s, d, n=name: metrics.half_mass_share(X.occurrence(s, d, n), X.segments(s, d, n).count()).withColumn("share", F.round("share", 6)), HALF.format(occ=occ_sql(name)))
add("storage_curve", lambda s, d: X.occurrence(s, d, "L3").where("column = 'ship_mode'"), f"select * from ({occ_sql('L3')}) where column = 'ship_mode'")
add("storage_curve_clustered", lambda s, d: X.occurrence(s, d, "L2").where("column = 'ship_mode'"), f"select * from ({occ_sql('L2')}) where column = 'ship_mode'")
add("storage_curve_reviews", lambda s, d: X.occurrence(s, d, "R3").where("column in ('source', 'lang')"), f"select * from ({occ_sql('R3')}) where column in ('source', 'lang')")

# draws


def draws_sql(where: tuple, n: int, seed: str, percent: int | None = None) -> str:
    counts = ", ".join(f"count(*) filter (where {c}::varchar = '{v}') as c{i}" for i, (c, v) in enumerate(where))
    product = " * ".join(f"c{i}" for i in range(len(where)))
    keep = f"before * 100 < w_total * {percent} or draw_no < 2" if percent else "true"
    return f"""with {X.layout_sql('L3')}, w as (select seg_id, ({product})::hugeint as weight from (select seg_id, {counts} from fx group by seg_id) where {product} > 0),
cum as (select *, sum(weight) over (order by seg_id) as high, sum(weight) over () as w_total from w),
k as (select i as draw_no, (('0x' || substr(md5('{seed}:' || i), 1, 13))::bigint)::hugeint % (select max(w_total) from cum) as r from range({n}) t(i)),
d0 as (select draw_no, seg_id, weight, w_total from k join cum on r >= high - weight and r < high),
d1 as (select *, coalesce(sum(weight) over (order by draw_no rows between unbounded preceding and 1 preceding), 0) as before from d0)
select draw_no, seg_id from d1 where {keep}"""


_DRAWS_FIXED = f"select draw_no, seg_id from ({draws_sql(MAIL, 20_000, '7')}) where draw_no < (select greatest(2, ceil(sum(c)::double * sum(c)::double / sum(c * c)::double * 200000 / 1000000)) from (with {X.layout_sql('L3')} select count(*) as c from fx where ship_mode = 'MAIL' group by seg_id))"
_cases = lambda *w: [Case("x", x) for x in w]
add("draws_single", lambda s, d: draws.draw_many(W.included(s, d, _cases(MAIL)), 200, "7").select("draw_no", "seg_id"), draws_sql(MAIL, 200, "7"))
add("draws_window", lambda s, d: draws.draw_window(W.included(s, d, _cases(MAIL)), 200, "7").select("draw_no", "seg_id"), draws_sql(MAIL, 200, "7"))
add("draws_indep2", lambda s, d: draws.draw_many(W.included(s, d, _cases(Q2)), 200, "8").select("draw_no", "seg_id"), draws_sql(Q2, 200, "8"))
add("draws_sequential", lambda s, d: draws.draw_segments(W.included(s, d, _cases(MAIL)), 20, "7").select("draw_no", "seg_id"), draws_sql(MAIL, 4000, "7", 20))
add("draws_fixed", lambda s, d: draws.draw_segments(W.included(s, d, _cases(MAIL)), 20, "7", "fixed").select("draw_no", "seg_id"), _DRAWS_FIXED)
add("draws_multinomial", lambda s, d: draws.draw_multinomial(W.included(s, d, _cases(MAIL)), 500))  # its generator has no SQL twin; the tests hold it against the weights
add("draws_many", lambda s, d: draws.multiplicities(draws.draw_segments(W.included(s, d, [Case(m, (("ship_mode", m),)) for m in MODES]), 10, "7")).select("subset_id", "seg_id", "multiplicity"), " union all ".join(f"select '{m}' as subset_id, seg_id, count(*) as multiplicity from ({draws_sql((('ship_mode', m),), 4000, '7', 10)}) group by seg_id" for m in MODES))


def draw_quantity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Deviation of the drawn subset rows from the share asked for."""
    drawn = draws.draw_segments(W.included(spark, sf_dir, _cases(MAIL)), 10, "7")
    counts = X.occurrence(spark, sf_dir, "L3").where("column = 'ship_mode' and value = 'MAIL'").select("seg_id", F.col("occ").alias("m"))
    return metrics.quantity_deviation(drawn, counts, 10).select(F.round("deviation", 6).alias("deviation"))


add("draw_quantity", draw_quantity, f"with c as (select seg_id, occ as m from ({occ_sql('L3')}) where column = 'ship_mode' and value = 'MAIL'), d as ({draws_sql(MAIL, 4000, '7', 10)}) select round((sum(m) * 100 - (select sum(m) from c) * 10)::double / ((select sum(m) from c) * 10), 6) as deviation from d join c on d.seg_id = c.seg_id")


def splits_locality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Read plans of the segments drawn for a fifth of one subset."""
    places = X.segments(spark, sf_dir, "L3").select("seg_id", F.expr("seg_id % 6").alias("node"), F.expr("(seg_id % 6) div 3").alias("rack"))
    drawn = draws.draw_segments(W.included(spark, sf_dir, _cases(MAIL)), 20, "7")
    return draws.plan_splits(drawn, places, 8).select("split_id", "place", F.size("seg_ids").cast("long").alias("n"), F.expr("aggregate(seg_ids, 0L, (a, x) -> a + x)").alias("ids"))


add("splits_locality", splits_locality, f"""with p as (select distinct seg_id, seg_id % 6 as node, (seg_id % 6) // 3 as rack from ({draws_sql(MAIL, 4000, '7', 20)})),
a as (select *, (row_number() over (partition by rack, node order by seg_id) - 1) // 8 as k, count(*) over (partition by rack, node) as n from p),
b as (select seg_id, rack, (row_number() over (partition by rack order by seg_id) - 1) // 8 as k, count(*) over (partition by rack) as n from a where k >= n // 8),
c as (select seg_id, (row_number() over (order by seg_id) - 1) // 8 as k from b where k >= n // 8)
select 'node/' || rack || '/' || node || '/' || k as split_id, 'node' as place, count(*) as n, sum(seg_id)::bigint as ids from a where k < n // 8 group by rack, node, k
union all select 'rack/' || rack || '/' || k, 'rack', count(*), sum(seg_id)::bigint from b where k < n // 8 group by rack, k
union all select 'any/' || k, 'any', count(*), sum(seg_id)::bigint from c group by k""")

# estimates
add_cases("est_sum", [Case("MAIL", MAIL)])
add_cases("est_count", [Case("MAIL", MAIL, agg="COUNT"), Case("AIR", (("ship_mode", "AIR"),), agg="COUNT")])
add_cases("est_count_indep2", [Case("q2", Q2, agg="COUNT")])
add_cases("est_count_unmapped", [Case("q2", Q2, agg="COUNT", mapped=("ship_mode",))])  # the size of a subset with an unmapped column, from draws
add_cases("est_fraction", [Case("MAIL", MAIL, percent=0.5)])
add_cases("est_avg", [Case(m, (("ship_mode", m),), agg="AVG_KNOWN") for m in ("MAIL", "SHIP")])
add_cases("est_avg_ratio", [Case("q2", Q2, agg="AVG"), Case("air5", (("ship_mode", "AIR"), ("disc", 5)), agg="AVG")])
add_cases("est_proportion", [Case("MAIL", MAIL, agg="AVG", measure="case when qty > 25 then 1 else 0 end", scale=1.0)])
add_cases("est_many", [Case(m, (("ship_mode", m),)) for m in MODES])
for k, where in enumerate((MAIL, Q2, Q3), 1):
    add_cases(f"est_q{k}", [Case(f"q{k}", where, mapped=("ship_mode",))])
for k, where in enumerate((FR4, FR5, FR6), 4):
    add_cases(f"est_q{k}", [Case(f"q{k}", where, "R3", measure="n_chars", percent=20, scale=1.0, mapped=("lang",))])


def grouped(agg: str, measure: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """By return flag from the draws of one subset."""
        from .plans.api import approx

        job = approx(X.stored(spark, sf_dir, "L3"), X.occurrence(spark, sf_dir, "L3"), X.segments(spark, sf_dir, "L3")).where(ship_mode="MAIL").group_by("returnflag").ratio(0.2).seed("7")
        out = {"SUM": job.sum, "AVG": job.avg, "PROPORTION": job.proportion, "COUNT": lambda _: job.count()}[agg](measure).run()
        return out.select("returnflag", "draws", F.round("estimate", 6 if agg in ("AVG", "PROPORTION") else 2).alias("estimate"), F.round("bound", 6 if agg in ("AVG", "PROPORTION") else 2).alias("bound"))

    return run


def grouped_sql(agg: str, y: str) -> str:
    z = "coalesce({0}, 0)::double * ((select sum(weight) from w)::double / weight::double)"
    if agg in ("SUM", "COUNT"):
        stats = "st as (select returnflag, count(*) as draws, avg(zy) as estimate, var_samp(zy) / count(*) as variance from z group by returnflag)"
    else:
        stats = """mean as (select returnflag, avg(zy) as my, avg(zm) as mm, count(*) as draws from z group by returnflag),
st as (select z.returnflag, max(draws) as draws, max(my) / max(mm) as estimate, sum(pow(zy - my / mm * zm, 2)) / (max(draws) * (max(draws) - 1) * max(mm) * max(mm)) as variance from z join mean on z.returnflag = mean.returnflag group by z.returnflag)"""
    digits = 6 if agg in ("AVG", "PROPORTION") else 2
    return f"""with {X.layout_sql('L3')}, {W.t_sql()}, d as ({draws_sql(MAIL, 4000, '7', 20)}),
w as (select seg_id, count(*) as weight from fx where ship_mode = 'MAIL' group by seg_id), f as (select distinct returnflag from fx where ship_mode = 'MAIL' and seg_id in (select seg_id from d)),
y as (select seg_id, returnflag, count(*) as m, sum({y}) as y from fx where ship_mode = 'MAIL' group by all),
z as (select f.returnflag, {z.format('y')} as zy, {z.format('m')} as zm from d cross join f join w on d.seg_id = w.seg_id left join y on d.seg_id = y.seg_id and f.returnflag = y.returnflag),
{stats}
select returnflag, draws, round(estimate, {digits}) as estimate, round(t * sqrt(variance), {digits}) as bound from st join tq on st.draws - 1 = tq.df"""


for _name, _agg, _measure, _y in (("est_grouped", "SUM", "qty", "qty"), ("est_grouped_count", "COUNT", "", "1"), ("est_grouped_avg", "AVG", "qty", "qty"), ("est_grouped_proportion", "PROPORTION", "qty > 25", "case when qty > 25 then 1 else 0 end")):
    add(_name, grouped(_agg, _measure), grouped_sql(_agg, _y))


def est_template(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user statistic: mean price per unit of quantity, from sums of both."""
    drawn = draws.draw_segments(W.included(spark, sf_dir, _cases(MAIL)), 20, "7")
    job = estimators.ApproxJob({"p": F.col("price_c"), "k": F.col("qty")}, F.round(F.col("p") / F.col("k"), 6))
    return job.run(X.stored(spark, sf_dir, "L3").read(drawn), drawn, Case("", MAIL).condition())


add("est_template", est_template, f"with {X.layout_sql('L3')}, d as ({draws_sql(MAIL, 4000, '7', 20)}), y as (select seg_id, count(*) as m, sum(price_c) as p, sum(qty) as k from fx where ship_mode = 'MAIL' group by seg_id) select 'x' as subset_id, round(sum(p::double / m) / sum(k::double / m), 6) as value from d join y on d.seg_id = y.seg_id")

# baselines
EPB = Case("MAIL", MAIL, percent=10)
add("epb_sum", lambda s, d: W.epb(s, d, EPB), W.epb_sql(EPB))
add("epb_ratio_scaled", lambda s, d: W.epb(s, d, EPB, scaling="ratio"), W.epb_sql(EPB, scaling="ratio"))
EPB_ALL = Case("MAIL", MAIL, percent=100)
add("epb_full", lambda s, d: W.epb(s, d, EPB_ALL, fpc=False), W.epb_sql(EPB_ALL, fpc=False))
add("epb_reviews", lambda s, d: W.epb(s, d, Case("fr", FR4, "R3", measure="n_chars", percent=20, scale=1.0)), W.epb_sql(Case("fr", FR4, "R3", measure="n_chars", percent=20, scale=1.0)))
add_cases("ows_block", [Case("MAIL", MAIL, size=2000)])
for k, where in enumerate((MAIL, Q2, Q3), 1):
    c = Case(f"q{k}", where)
    add(f"off_uniform_q{k}", lambda s, d, c=c: W.offline(s, d, c, "uniform", 5000), W.offline_sql(c, "uniform", 5000))
    add(f"off_stratified_q{k}", lambda s, d, c=c: W.offline(s, d, c, "stratified", 1000), W.offline_sql(c, "stratified", 1000))
for k, where in enumerate((FR4, FR5, FR6), 4):
    c = Case(f"q{k}", where, "R3", measure="n_chars", percent=20, scale=1.0)
    add(f"off_stratified_q{k}", lambda s, d, c=c: W.offline(s, d, c, "stratified", 60), W.offline_sql(c, "stratified", 60))
    add(f"off_uniform_q{k}", lambda s, d, c=c: W.offline(s, d, c, "uniform", 200), W.offline_sql(c, "uniform", 200))
for k, c in enumerate([Case("", MAIL), Case("", Q2), Case("", Q3), *[Case("", w, "R3", measure="n_chars") for w in (FR4, FR5, FR6)]], 1):
    add(f"exact_q{k}", lambda s, d, c=c: baselines.exact(X.layout(s, d, c.layout), c.condition(), c.value()), f"with {X.layout_sql(c.layout)} select coalesce(sum({c.measure}), 0)::bigint as total, count(*) as n from fx where {c.sql_condition()}")
_build = lambda df: df.groupBy("ship_mode").agg(F.count("*").alias("kept"), F.sum("ord").alias("ords"))
_rank = "row_number() over ({part} order by ('0x' || substr(md5('u:' || ord), 1, 13))::bigint, ord)"
add("off_uniform_build", lambda s, d: _build(baselines.uniform_sample(X.layout(s, d, "L1"), F.col("ord"), 5000)), f"with {X.layout_sql('L1')} select ship_mode, count(*) as kept, sum(ord)::bigint as ords from (select *, {_rank.format(part='')} as k from fx) where k <= 5000 group by ship_mode")
_strat = f"with {X.layout_sql('L1')} select ship_mode, count(*) as kept, sum(ord)::bigint as ords from (select *, {_rank.format(part='partition by ship_mode')} as k from fx) where k <= 300 group by ship_mode"
add("off_stratified_build", lambda s, d: _build(baselines.stratified_sample(X.layout(s, d, "L1"), "ship_mode", F.col("ord"), 300)), _strat)
add("off_stratified_scans", lambda s, d: _build(baselines.stratified_sample_by_scans(X.layout(s, d, "L1"), "ship_mode", F.col("ord"), 300)), _strat)
_online = "('0x' || substr(md5('o:' || ord), 1, 13))::bigint"
add("uniform_online", lambda s, d: baselines.uniform_online(X.layout(s, d, "L1"), F.col("ord"), 10).agg(F.count("*").alias("kept"), F.sum("price_c").alias("price_c")), f"with {X.layout_sql('L1')} select count(*) as kept, sum(price_c)::bigint as price_c from fx where {_online} < {10 * 2**52 // 100}")
add("stratified_online", lambda s, d: baselines.stratified_online(X.layout(s, d, "L1"), "ship_mode", F.col("ord"), {"MAIL": 50, "AIR": 5}).groupBy("ship_mode").agg(F.count("*").alias("kept")), f"with {X.layout_sql('L1')} select ship_mode, count(*) as kept from fx where (ship_mode = 'MAIL' and {_online} < {50 * 2**52 // 100}) or (ship_mode = 'AIR' and {_online} < {5 * 2**52 // 100}) group by ship_mode")
#: Blocks of the motivating example, those drawn of them, and repetitions.
BLOCKS, TENTH, REPS = 250, 25, 500


def zipf_illustration(spark: SparkSession, sf_dir: str, reps: int = REPS) -> DataFrame:
    """How often a tenth of 250 equally likely blocks of the power-law layout finds less than a tenth of the MAIL rows, and how often weighted draws do."""
    from pyspark.sql import Window

    rows = X.layout(spark, sf_dir, "L3")
    n = rows.count()
    counted = rows.groupBy(F.expr(f"cast((ord - 1) * {BLOCKS} div {max(n, 1)} as int)").alias("block")).agg(F.sum((F.col("ship_mode") == "MAIL").cast("long")).alias("occ"))
    blocks = written(counted, "blocks")
    size = blocks.agg(F.sum("occ").alias("size"))
    few = (F.col("found") * 10 < F.col("size")).cast("double")
    reps_df = spark.range(reps).withColumnRenamed("id", "rep")
    u = draws.uniform52(F.concat_ws(":", F.lit("z"), F.col("rep").cast("string")), F.col("block"))
    picked = reps_df.crossJoin(F.broadcast(blocks)).withColumn("u", u)
    first = picked.withColumn("k", F.row_number().over(Window.partitionBy("rep").orderBy("u", "block"))).where(f"k <= {TENTH}")
    found = first.groupBy("rep").agg(F.sum("occ").alias("found")).crossJoin(F.broadcast(size))
    equal = found.agg(F.round(F.avg(few), 6).alias("p_few"), F.round(F.avg("found"), 6).alias("mean_found"))
    # the same number of draws in proportion to the counts
    ranges = draws.prefix_ranges(blocks.select(F.lit("z").alias("subset_id"), F.col("block").cast("long").alias("seg_id"), F.col("occ").alias("weight")))
    points = reps_df.select("rep", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(TENTH - 1).cast("long"))).alias("draw_no")).crossJoin(F.broadcast(size))
    points = points.withColumn("r", draws.uniform52(F.concat_ws(":", F.lit("zw"), F.col("rep").cast("string")), F.col("draw_no")) % F.col("size"))
    hit = points.join(F.broadcast(ranges), F.expr("r >= low and r < high")).groupBy("rep", "size").agg(F.sum("weight").alias("found"))
    return equal.crossJoin(hit.agg(F.round(F.avg(few), 6).alias("p_few_weighted"), F.round(F.avg("found"), 6).alias("mean_found_weighted")))


add("zipf_illustration", zipf_illustration, f"with {X.layout_sql('L3')}, b as materialized (select ((ord - 1) * {BLOCKS} // (select count(*) from fx))::integer as block, count(*) filter (where ship_mode = 'MAIL') as occ from fx group by 1), s as (select sum(occ)::bigint as size from b), p as (select rep, occ, row_number() over (partition by rep order by ('0x' || substr(md5('z:' || rep || ':' || block), 1, 13))::bigint, block) as k from range({REPS}) t(rep), b), f as (select rep, sum(occ) as found from p where k <= {TENTH} group by rep), c as (select occ, sum(occ) over (order by block) as high from b where occ > 0), g as (select rep, sum(occ) as found from (select rep, ('0x' || substr(md5('zw:' || rep || ':' || i), 1, 13))::bigint % size as r from range({REPS}) t(rep), range({TENTH}) k(i), s) join c on r >= high - occ and r < high group by rep) select round(avg((f.found * 10 < size)::integer::double), 6) as p_few, round(avg(f.found), 6) as mean_found, round(avg((g.found * 10 < size)::integer::double), 6) as p_few_weighted, round(avg(g.found), 6) as mean_found_weighted from f join g on f.rep = g.rep, s")

# segment size
_EVENT_BYTES = "32 + octet_length(event_type) + octet_length(props)"  # of a record: four numbers or times, and two texts


def size_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The advisor's segment sizes for the mean record of lineitem's and of the events' rows, in well and badly mixed storage."""
    line = table(spark, sf_dir, "lineitem").select(F.lit("lineitem").alias("source"), F.expr("76 + octet_length(l_returnflag) + octet_length(l_linestatus)").alias("b"))
    events = table(spark, sf_dir, "events").select(F.lit("events").alias("source"), F.expr(_EVENT_BYTES).alias("b"))
    return segment_size.segment_size_table(line.union(events))


add("segment_size_table", size_table, f"""with r as (select 'lineitem' as source, 76 + strlen(l_returnflag) + strlen(l_linestatus) as b from lineitem union all select 'events', {_EVENT_BYTES.replace('octet_length', 'strlen')} from events),
m as (select source, sum(b)::bigint // count(*) as record_bytes from r group by source)
select source, record_bytes, rho::double as rho, greatest(1.0, round(sqrt(1e5::double / record_bytes * 100 * (1 - rho::double) / rho::double)))::double as best_size from m, (values (0.01), (0.5)) y(rho)""")
_RHO = """with {lay}, p as (select seg_id, count(*) as n, sum({m}::double) as s, sum({m}::double * {m}) as q from fx group by seg_id), t as (select count(*) as k, sum(n)::double as n, sum(s) as s, sum(q) as q, sum(s * s / n) as b from p),
v as (select *, (b - s * s / n) / (k - 1) as msb, (q - b) / (n - k) as msw from t) select k as segments, round(greatest((msb - msw) / (msb + (n / k - 1) * msw), 0), 6) as rho from v"""
_rho = lambda df: df.select("segments", F.round("rho", 6).alias("rho"))
add("homogeneity_lineitem", lambda s, d: _rho(segment_size.homogeneity(X.layout(s, d, "L1"), "qty")), _RHO.format(lay=X.layout_sql("L1"), m="qty"))
add("homogeneity_clustered", lambda s, d: _rho(segment_size.homogeneity(X.layout(s, d, "L2"), "ship_year")), _RHO.format(lay=X.layout_sql("L2"), m="ship_year"))
add("homogeneity_documents", lambda s, d: _rho(segment_size.homogeneity(X.layout(s, d, "R1"), "n_chars")), _RHO.format(lay=X.layout_sql("R1"), m="n_chars"))
CURVE = (1, 10, 50, 100, 200, 1000)


def cost_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost by segment size of a SUM of lineitem's quantity with a standard error of 1 %, at the homogeneity of the segments of the layout by ship date."""
    rows = X.layout(spark, sf_dir, "L2")
    own = rows.agg(F.count("*").cast("double").alias("n"), F.sum("qty").cast("double").alias("s"), F.sum(F.col("qty") * F.col("qty")).cast("double").alias("q"))
    rho = segment_size.homogeneity(rows, "ship_year").select(F.round("rho", 6).alias("rho"))
    own = own.crossJoin(F.broadcast(rho)).withColumn("s2", (F.col("q") - F.col("s") * F.col("s") / F.col("n")) / (F.col("n") - 1)).withColumn("variance", F.col("s") * 0.01 * (F.col("s") * 0.01))
    own = own.withColumn("size", F.explode(F.array(*[F.lit(float(x)) for x in CURVE])))
    return own.select("size", F.round(segment_size.cost_at_variance(F.col("size"), F.col("rho"), 100.0, 1.0, F.col("n"), F.col("s2"), F.col("variance")), 6).alias("cost"))


add("cost_curve", cost_curve, f"""with h as ({_RHO.format(lay=X.layout_sql("L2"), m="ship_year")}), o as (select count(*)::double as n, sum(l_quantity::bigint)::double as s, sum(l_quantity::bigint * l_quantity::bigint)::double as q from lineitem),
v as (select n, (q - s * s / n) / (n - 1) as s2, s * 0.01::double * (s * 0.01::double) as variance, rho, x::double as size from o, h, (values {', '.join(f'({x})' for x in CURVE)}) t(x)),
c as (select size, n * n * s2 * (1 + (size - 1) * rho) / (variance * size) as m from v) select size, round(m * 100.0::double + m * size * 1.0::double, 6) as cost from c""")


# bootstrap and error bound
REPLICATES = 500


def _boot(spark, sf_dir, statistic):
    drawn = draws.draw_segments(W.included(spark, sf_dir, _cases(MAIL)), 40, "7")
    table = estimators.moments(X.stored(spark, sf_dir, "L3").read(drawn), drawn, Case("", MAIL).condition(), F.col("qty"), F.col("price_c"))
    out = estimators.bootstrap(written(table, "moments"), statistic, REPLICATES)
    return out.select(*[F.round(c, 4).alias(c) for c in ("estimate", "std_err", "lower", "upper")])


def _boot_sql(statistic: str) -> str:
    case = "8"
    for k, limit in reversed(list(enumerate(estimators.poisson_limits()))):
        case = f"case when u < {limit} then {k} else {case} end"
    slope = "(n * sxy - sx * sy) / (n * sxx - sx * sx)"
    form = {"ratio": "sy / sx", "slope": slope, "intercept": f"(sy - {slope} * sx) / n", "corr": "(n * sxy - sx * sy) / sqrt((n * sxx - sx * sx) * (n * syy - sy * sy))"}[statistic]
    sums = lambda w: ", ".join(f"sum({c} * w / m * {w}) as {c}" for c in ("sx", "sy", "sxx", "sxy", "syy")) + f", sum(w * {w}) as n"
    return f"""with {X.layout_sql('L3')}, d as ({draws_sql(MAIL, 4000, '7', 40)}),
y as (select seg_id, count(*)::double as m, sum(qty)::double as sx, sum(price_c)::double as sy, sum(qty * qty)::double as sxx, sum(qty * price_c)::double as sxy, sum(price_c * price_c)::double as syy, (select count(*) from fx where ship_mode = 'MAIL')::double as w from fx where ship_mode = 'MAIL' group by seg_id),
z as (select d.draw_no, y.* from d join y on d.seg_id = y.seg_id),
r0 as (select z.*, b, ('0x' || substr(md5('b:' || b || ':' || draw_no), 1, 13))::bigint as u from z, range({REPLICATES}) t(b)), r1 as (select *, {case} as k from r0),
r2 as (select b, {sums('k')} from r1 group by b), th as (select {form} as theta from r2 where n > 0), p as (select {sums('1')} from z)
select round((select {form} from p), 4) as estimate, round(stddev_samp(theta), 4) as std_err, round(quantile_cont(theta, 0.005), 4) as lower, round(quantile_cont(theta, 0.995), 4) as upper from th"""


for name, statistic in (("boot_ratio", "ratio"), ("boot_regression", "slope"), ("boot_intercept", "intercept"), ("boot_corr", "corr")):
    add(name, lambda s, d, k=statistic: _boot(s, d, k), _boot_sql(statistic))


def error_bound_run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bound of 1 % at 99 %: pilot of 30 draws, then the draws that its spread asks for."""
    from .plans.api import approx

    return approx(X.stored(spark, sf_dir, "L3"), X.occurrence(spark, sf_dir, "L3"), X.segments(spark, sf_dir, "L3")).where(ship_mode="MAIL").sum("price_c").error(0.01).seed("7").run()


add("error_bound_run", error_bound_run)


def error_bound_held(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the answers, one in all and one a return flag, hold the bound asked for and cover the exact value."""
    from .plans.api import approx

    rows = X.stored(spark, sf_dir, "L3")
    job = lambda: approx(rows, X.occurrence(spark, sf_dir, "L3"), X.segments(spark, sf_dir, "L3")).where(ship_mode="MAIL").sum("price_c").seed("7")
    exact = rows.rows.where("ship_mode = 'MAIL'").groupBy(F.col("returnflag").alias("key")).agg(F.sum("price_c").alias("exact"))
    exact = exact.union(exact.agg(F.lit("all").alias("key"), F.sum("exact").alias("exact")))
    got = job().error(0.01).run().withColumn("key", F.lit("all")).select("key", "estimate", "bound").union(job().group_by("returnflag").error(0.05, 0.95).run().select("returnflag", "estimate", "bound"))
    limit = F.when(F.col("key") == "all", 0.01).otherwise(0.05) * F.abs("estimate")
    return exact.join(got, "key", "left").select("key", "exact", (F.col("bound") <= limit).alias("held"))


add("error_bound_held", error_bound_held, f"with {X.layout_sql('L3')} select coalesce(returnflag, 'all') as key, sum(price_c)::bigint as exact, true as held from fx where ship_mode = 'MAIL' group by rollup (returnflag)")

# workloads


def add_measured(name: str, cases: list[Case]) -> None:
    """Cases with their exact values and measures; one job a layout and size."""
    add(name, lambda s, d: W.measured_curve(s, d, cases), W.measured_curve_sql(cases))


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _united(parts: list[str]) -> str:
    return " union all by name ".join(f"(select * from ({p}))" for p in parts)


add_measured("w5_sum_modes", [Case(m, (("ship_mode", m),)) for m in ("AIR", "RAIL", "TRUCK")])
add_measured("w5_avg_modes", [Case(m, (("ship_mode", m),), agg="AVG_KNOWN") for m in ("MAIL", "SHIP")])
add_measured("w5_reviews", [Case(x, (("source", x),), "R3", measure="n_chars", percent=20, scale=1.0) for x in ("src0", "src3", "src7", "src11", "src19")])
#: Shares of Fig. 9 to 11, and the three sampling quantities of Fig. 15 and 16, each twice the one before.
SHARES, QUANTITIES = (5, 10, 20, 40), (10, 20, 40)
add_measured("w7_even_skew", [Case(f"{n}-{p}", MAIL, n, percent=p) for n in ("L1", "L3") for p in SHARES])
_CHARS = {"measure": "n_chars", "scale": 1.0}
W8 = [Case(f"{n}-{z}-{p}", w, n, size=z, percent=p, **more) for n, w, more in (("L3", MAIL, {}), ("R3", FR4, _CHARS)) for z in (100, 1000) for p in SHARES]
add_measured("w8_segment_size", W8)

#: Fig. 11: segments and storage blocks as units of the method, and equal-probability blocks, at the same shares.
W9 = {
    "w9_unit": [Case(f"{unit}-{p}", MAIL, size=z, percent=p) for unit, z in (("segment", 100), ("block", 2000)) for p in SHARES],
    "w9_unit_reviews": [Case(f"{unit}-{p}", FR4, "R3", size=z, percent=p, **_CHARS) for unit, z in (("segment", 20), ("block", 200)) for p in SHARES],
}
W9_EPB = {name: [Case(f"equal-{c.percent}", c.where, c.layout, size=c.size, percent=c.percent, measure=c.measure, scale=c.scale) for c in cases if c.label.startswith("block")] for name, cases in W9.items()}
#: Equal-probability blocks at a full read, still taken for a sample, against the method at a tenth.
W10 = {"w10_full_epb": (Case("MAIL-10", MAIL, size=100), Case("equal-100", MAIL, size=2000, percent=100)), "w10_full_epb_reviews": (Case("fr-10", FR4, "R3", size=20, **_CHARS), Case("equal-100", FR4, "R3", size=200, percent=100, **_CHARS))}


def unit(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return W.measured_curve(spark, sf_dir, W9[name]).unionByName(W.epb_measured(spark, sf_dir, W9_EPB[name]))


def unit_sql(name: str) -> str:
    return _united([W.measured_curve_sql(W9[name]), *[W.epb_sql(c, measures=True) for c in W9_EPB[name]]])


def full_epb(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    own, epb = W10[name]
    return W.measured(spark, sf_dir, [own]).unionByName(W.epb_measured(spark, sf_dir, [epb], fpc=False))


def full_epb_sql(name: str) -> str:
    own, epb = W10[name]
    return _united([W.measured_curve_sql([own]), W.epb_sql(epb, fpc=False, measures=True)])


def ratios(measured: DataFrame, share: bool = True) -> DataFrame:
    """Width of the bound and data read of equal-probability blocks over those of the method, unit by unit."""
    key = F.regexp_extract("subset_id", "-([0-9]+)$", 1) if share else F.lit("")
    rows = measured.select(F.split("subset_id", "-")[0].alias("unit"), key.alias("share"), "relative_bound", "input_ratio")
    epb, own = rows.where("unit = 'equal'").alias("e"), rows.where("unit <> 'equal'").alias("o")
    return own.join(epb, F.expr("o.share = e.share")).select("o.unit", "o.share", F.round(metrics.width_ratio(F.col("e.relative_bound"), F.col("o.relative_bound")), 3).alias("width_ratio"), F.round(metrics.width_ratio(F.col("e.input_ratio"), F.col("o.input_ratio")), 3).alias("data_ratio"))


def ratios_sql(sql: str, share: bool = True) -> str:
    key = "regexp_extract(subset_id, '-([0-9]+)$', 1)" if share else "''"
    return f"""with r as (select split_part(subset_id, '-', 1) as unit, {key} as share, relative_bound, input_ratio from ({sql}))
select o.unit, o.share, round(e.relative_bound / nullif(o.relative_bound, 0), 3) as width_ratio, round(e.input_ratio / o.input_ratio, 3) as data_ratio from r o join r e on o.share = e.share where o.unit <> 'equal' and e.unit = 'equal'"""


for _name in W9:
    add(_name, lambda s, d, n=_name: unit(s, d, n), unit_sql(_name))
    add(_name.replace("unit", "ratios"), lambda s, d, n=_name: ratios(unit(s, d, n)), ratios_sql(unit_sql(_name)))
for _name in W10:
    add(_name, lambda s, d, n=_name: full_epb(s, d, n), full_epb_sql(_name))
    add(_name.replace("full_epb", "ratios"), lambda s, d, n=_name: ratios(full_epb(s, d, n), False), ratios_sql(full_epb_sql(_name), False))


#: Several values for every conjunction of a query set; their measures are averaged.
MODE_VALUES = (("MAIL", 5, 2), ("AIR", 3, 4), ("TRUCK", 7, 6))
DOC_VALUES = (("fr", 1, 0), ("de", 1, 0), ("en", 1, 0))


def _quantities(first: int, columns: tuple[str, ...], values: tuple, **more) -> list[Case]:
    """Every query set and value at every quantity, with a map of its first column and of all; the first set has one column."""
    out = []
    for k in range(len(columns)):
        for v in values:
            where = tuple(zip(columns, v))[: k + 1]
            for p in QUANTITIES:
                out += [Case(f"q{first + k}/{m}/{p}/{v[0]}", where, percent=p, mapped=cols, **more) for m, cols in ((("one", columns[:1]), ("all", ())) if k else (("one", ()),))]
    return out


W12 = _quantities(1, ("ship_mode", "disc", "tax"), MODE_VALUES)
W13 = _quantities(4, ("lang", "quality", "toxic"), DOC_VALUES, layout="R3", **_CHARS)
add_measured("w12_method", W12)
add_measured("w13_reviews", W13)
#: Offline samples of one fixed size: rows of the uniform sample, rows a stratum.
OFFLINE = {"w12": (5000, 1000), "w13": (200, 60)}


def _offline_cases(cases: list[Case], caps: tuple[int, int]) -> list[tuple[Case, str, int]]:
    """Every conjunction once, on both offline samples, labelled as the method's."""
    whole = {c.where: c for c in cases if c.percent == QUANTITIES[0] and "/one/" in c.label}
    return [(replace(c, label=f"{c.label.split('/')[0]}/{kind}/fixed/{c.where[0][1]}"), kind, cap) for c in whole.values() for kind, cap in zip(("uniform", "stratified"), caps)]


def averaged(measured: DataFrame) -> DataFrame:
    """(set, method, share, queries, mean_error, mean_bound, mean_input_ratio) over the values of every query set."""
    part = lambda i: F.split("subset_id", "/")[i]
    rows = measured.select(part(0).alias("set"), part(1).alias("method"), part(2).alias("share"), "actual_error", "relative_bound", "input_ratio")
    return rows.groupBy("set", "method", "share").agg(F.count("*").alias("queries"), F.round(F.avg(F.abs("actual_error")), 5).alias("mean_error"), F.round(F.avg("relative_bound"), 5).alias("mean_bound"), F.round(F.avg("input_ratio"), 5).alias("mean_input_ratio"))


def averaged_sql(sql: str) -> str:
    part = lambda i: f"split_part(subset_id, '/', {i})"
    return f"""select {part(1)} as set, {part(2)} as method, {part(3)} as share, count(*) as queries, round(avg(abs(actual_error)), 5) as mean_error, round(avg(relative_bound), 5) as mean_bound, round(avg(input_ratio), 5) as mean_input_ratio
from ({sql}) group by all"""


for _name, _cases12 in (("w12", W12), ("w13", W13)):
    _off = _offline_cases(_cases12, OFFLINE[_name])
    _off_sql = _united([W.offline_sql(*x, True) for x in _off])
    add(f"{_name}_offline", lambda s, d, o=_off: W.offline_measured(s, d, o), _off_sql)
    add(f"{_name}_comparison", lambda s, d, o=_off, c=_cases12: averaged(W.measured_curve(s, d, c).unionByName(W.offline_measured(s, d, o))), averaged_sql(_united([W.measured_curve_sql(_cases12), _off_sql])))


def scan_metrics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that the scans of one estimate read, from Spark's own metrics, against the rows of its drawn segments."""
    case = Case("MAIL", MAIL, percent=10)
    drawn = W.drawn_for(spark, sf_dir, [case])
    read = X.stored(spark, sf_dir, "L3").read(drawn)
    scans = metrics.scan_metrics(estimators.segment_totals(read, case.condition(), {"y": case.value()}))
    whole = drawn.select("seg_id").distinct().join(X.segments(spark, sf_dir, "L3"), "seg_id").agg(F.count("*").alias("segments"), F.sum("rows").alias("rows_of_drawn"))
    return whole.withColumn("rows_scanned", F.lit(sum(r for r, *_ in scans)))


def _scan_metrics_sql() -> str:
    read = f"with {X.layout_sql('L3')} select seg_id from fx"
    return f"select count(distinct seg_id) as segments, count(*) as rows_of_drawn, count(*) as rows_scanned from ({read}) where seg_id in (select seg_id from ({draws_sql(MAIL, 4000, '7', 10)}))"


add("scan_metrics", scan_metrics, _scan_metrics_sql())


def coverage(spark: SparkSession, sf_dir: str, seeds: int = 200, each: int = 25) -> DataFrame:
    """Share of seeds whose 99 % interval holds the exact SUM; every seed is a subset of one job."""
    occ, rows = X.occurrence(spark, sf_dir, "L3"), X.stored(spark, sf_dir, "L3").rows
    incl = inclusion.single(occ, "ship_mode", "MAIL").select(F.lit("a").alias("subset_id"), "seg_id", "weight")
    totals = estimators.segment_totals(rows, F.col("ship_mode") == "MAIL", {"y": F.col("price_c")})
    drawn = draws.draw_many(incl, each * seeds, "cov").withColumn("subset_id", F.expr(f"cast(draw_no div {each} as string)"))
    got = estimators.estimate_sum(estimators.expanded(drawn, totals, ["y"]), "y", W.CONFIDENCE)
    exact = rows.where("ship_mode = 'MAIL'").agg(F.sum("price_c").cast("double").alias("exact"))
    hit = metrics.covered(F.col("lower"), F.col("upper"), F.col("exact")).cast("int")
    return got.crossJoin(F.broadcast(exact)).agg(F.count("*").alias("seeds"), F.sum(hit).alias("covered"))


add("coverage", coverage, f"""with {X.layout_sql('L3')}, {W.t_sql()}, d as ({draws_sql(MAIL, 5000, 'cov')}),
y as (select seg_id, count(*)::double as m, sum(price_c)::double as y from fx where ship_mode = 'MAIL' group by seg_id), n as (select sum(m) as w, sum(y) as exact from y),
z as (select draw_no // 25 as s, y.y * w / m as z from d join y on d.seg_id = y.seg_id, n), st as (select s, avg(z) as e, sqrt(var_samp(z) / count(*)) as se, count(*) as k from z group by s)
select count(*) as seeds, sum((abs(e - exact) <= t * se)::integer)::bigint as covered from st join tq on k - 1 = df, n""")


def preprocessing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds and bytes of the map of one column against offline samples, as shares of the table's bytes, for both tables."""
    import time

    from .sources.workspace import fresh

    out = []
    for name, source, column, key, cap in (("L1", "lineitem", "ship_mode", "ord", 1000), ("R1", "documents", "source", "doc_id", 60)):
        rows = X.layout(spark, sf_dir, name)
        table_bytes = metrics.footprint(spark, f"{sf_dir}/{source}.parquet")
        makes = {
            "map": lambda: occurrence_map.build_map(rows, [column]),
            "offline uniform": lambda: baselines.uniform_sample(rows, F.col(key), cap),
            "offline stratified, one pass": lambda: baselines.stratified_sample(rows, column, F.col(key), cap),
            "offline stratified, one scan a stratum": lambda: baselines.stratified_sample_by_scans(rows, column, F.col(key), cap),
        }
        for artefact, make in makes.items():
            path, began = fresh(spark, "artefact"), time.time()
            make().write.parquet(path)
            size = metrics.footprint(spark, path)
            out.append((source, artefact, round(time.time() - began, 3), size, size / table_bytes))
    return spark.createDataFrame(out, "source string, artefact string, seconds double, bytes long, share double")


add("w11_preprocessing", preprocessing)
#: Mean bytes of a record of the two tables of the experiments, of a map entry, and shares of one subset kept offline. Fixed values.
RECORD_BYTES, ENTRY_BYTES, KEPT = {"L3": 130, "R3": 1500}, 16, (5, 10, 20, 40, 80)


def one_subset_storage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of an offline sample of one subset at rising quantities against those of its map entries, which stay the same."""
    parts = []
    for name, (column, value) in (("L3", MAIL[0]), ("R3", FR4[0])):
        own = occurrence_map.lookup(X.occurrence(spark, sf_dir, name), [(column, value)]).agg(F.sum("occ").alias("n"), F.count("*").alias("entries"))
        share = F.explode(F.array(*map(F.lit, KEPT)))
        rows = own.select(F.lit(name).alias("layout"), share.alias("percent"), "n", "entries")
        parts.append(rows.select("layout", "percent", (F.expr("n * percent div 100") * RECORD_BYTES[name]).alias("sample_bytes"), (F.col("entries") * ENTRY_BYTES).alias("map_bytes")))
    return _union(parts)


def _one_subset_sql() -> str:
    parts = []
    for name, where in (("L3", MAIL), ("R3", FR4)):
        kept = ", ".join(f"({p})" for p in KEPT)
        parts.append(f"with {X.layout_sql(name)}, o as (select count(*) as n, count(distinct seg_id) as entries from fx where {Case('', where).sql_condition()}) select '{name}' as layout, p::integer as percent, (n * p // 100 * {RECORD_BYTES[name]})::bigint as sample_bytes, (entries * {ENTRY_BYTES})::bigint as map_bytes from o, (values {kept}) t(p)")
    return _united(parts)


add("w11_one_subset", one_subset_storage, _one_subset_sql())


def speedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Wall-clock seconds of the method, equal-probability blocks and the exact run on one subset."""
    case = Case("MAIL", MAIL)
    runs = {"method": lambda: W.estimated(spark, sf_dir, [case]), "equal-probability blocks": lambda: W.epb(spark, sf_dir, case), "exact": lambda: baselines.exact(X.layout(spark, sf_dir, "L3"), case.condition(), case.value())}
    W.estimated(spark, sf_dir, [case]).collect()
    return spark.createDataFrame([(name, round(metrics.timed(run)[1], 3)) for name, run in runs.items()], "run string, seconds double")


add("speedup", speedup)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from . import relational_queries, stream_queries

    return Q | relational_queries.Q | stream_queries.Q


def oracle_sql() -> dict[str, str]:
    from . import relational_queries, stream_queries

    return SQL | relational_queries.SQL | stream_queries.SQL
