"""Operators around the methods: scans, predicates, joins, aggregates, windows, sorts, sets, functions. Each has SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import udfs
from .sources import readers
from .sources.workspace import table

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
_c = F.col


def add(name: str, run: Callable, sql: str | None = None) -> None:
    """``run`` gets a function from table names to tables."""
    Q[name] = lambda s, d: run(lambda t, *cols: table(s, d, t, list(cols) or None))
    if sql:
        SQL[name] = sql


def agg_n(df: DataFrame, *keys: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.count("*").alias("n"))


# sources and sinks
add("scan_parquet", lambda t: t("orders", "o_orderkey", "o_totalprice"), "select o_orderkey, o_totalprice from orders")
add("scan_position", lambda t: readers.with_position(t("orders")).select("o_orderkey", "row_index"), "select o_orderkey, o_orderkey as row_index from orders")
for _fmt in ("csv", "json"):
    add(f"scan_{_fmt}", lambda t, f=_fmt: readers.round_trip(t("orders", "o_orderkey", "o_orderstatus", "o_totalprice"), f), "select o_orderkey, o_orderstatus, o_totalprice from orders")
add("scan_text", lambda t: readers.round_trip(t("orders").select(F.concat_ws("|", "o_orderkey", "o_orderstatus").alias("value")), "text"), "select o_orderkey || '|' || o_orderstatus as value from orders")
add("scan_segments_source", lambda t: readers.segment_source(t("orders", "o_orderkey", "o_custkey"), "o_orderkey", 100, [2, 7]), "select o_orderkey, o_custkey from orders where o_orderkey // 100 in (2, 7)")
add("sink_partitioned", lambda t: readers.partitioned(t("orders", "o_orderkey", "o_orderstatus"), "o_orderstatus"), "select o_orderkey, o_orderstatus from orders")
add("sink_bucketed", lambda t: readers.bucketed(t("orders", "o_orderkey", "o_custkey"), "o_custkey", 4), "select o_orderkey, o_custkey from orders")

# projection and predicates
add("op_project", lambda t: t("lineitem").select("l_orderkey", (_c("l_quantity") * 2 + 1).alias("x")), "select l_orderkey, l_quantity * 2 + 1 as x from lineitem")
add("op_case", lambda t: agg_n(t("lineitem").select(F.when(_c("l_quantity") > 25, "many").otherwise("few").alias("size")), "size"), "select case when l_quantity > 25 then 'many' else 'few' end as size, count(*) as n from lineitem group by 1")
add("op_cast", lambda t: t("lineitem").select("l_orderkey", _c("l_quantity").cast("int").alias("q"), _c("l_linenumber").cast("string").alias("line")), "select l_orderkey, l_quantity::integer as q, l_linenumber::varchar as line from lineitem")
add("op_struct", lambda t: t("lineitem").select(F.struct("l_orderkey", "l_partkey").alias("k")).select("k.l_partkey"), "select l_partkey from lineitem")
for _name, _cond in {"eq": "l_returnflag = 'R'", "conj2": "l_returnflag = 'R' and l_linestatus = 'O'", "conj3": "l_returnflag = 'R' and l_linestatus = 'O' and l_linenumber = 3", "in": "l_linenumber in (1, 3)", "range": "l_quantity between 10 and 20", "not": "not (l_returnflag = 'R')", "or": "l_returnflag = 'R' or l_linenumber = 7"}.items():
    add(f"op_filter_{_name}", lambda t, c=_cond: t("lineitem").where(c).agg(F.count("*").alias("n"), F.sum("l_partkey").alias("k")), f"select count(*) as n, sum(l_partkey)::bigint as k from lineitem where {_cond}")
add("op_filter_like", lambda t: t("part").where(_c("p_name").like("%red%") & _c("p_name").rlike("[a-z]+ (ring|bolt)")).select("p_partkey"), "select p_partkey from part where p_name like '%red%' and regexp_matches(p_name, '[a-z]+ (ring|bolt)')")
add("op_filter_null", lambda t: t("documents", "doc_id").join(t("labels"), "doc_id", "left").where(_c("toxic").eqNullSafe(F.lit(None).cast("int"))).agg(F.count("*").alias("n")), "select count(*) as n from documents d left join labels l on d.doc_id = l.doc_id where toxic is null")

# joins
_lo = "select o_orderpriority, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1"
for _name, _side in {"broadcast_hash": readers.broadcast_within, "shuffle_hash": lambda o: o.hint("shuffle_hash"), "sort_merge": lambda o: o.hint("merge")}.items():
    add(f"join_{_name}", lambda t, side=_side: agg_n(t("lineitem", "l_orderkey").join(side(t("orders", "o_orderkey", "o_orderpriority")), _c("l_orderkey") == _c("o_orderkey")), "o_orderpriority"), _lo)
for _how in ("left", "right", "full"):  # shifted keys, so that both sides have rows without a partner
    add(f"join_{_how}", lambda t, h=_how: t("customer", "c_custkey").join(t("supplier").select((_c("s_suppkey") * 2 - 20).alias("c_custkey"), "s_nationkey"), "c_custkey", h), f"select coalesce(c.c_custkey, s.c_custkey) as c_custkey, s_nationkey from customer c {_how} join (select s_suppkey * 2 - 20 as c_custkey, s_nationkey from supplier) s on c.c_custkey = s.c_custkey")
add("join_theta", lambda t: t("nation", "n_nationkey", "n_regionkey").join(F.broadcast(t("region", "r_regionkey")), _c("n_regionkey") > _c("r_regionkey")).groupBy("n_nationkey").agg(F.count("*").alias("n")), "select n_nationkey, count(*) as n from nation join region on n_regionkey > r_regionkey group by 1")
add("join_semi", lambda t: t("documents", "doc_id").join(t("labels"), "doc_id", "left_semi"), "select doc_id from documents where doc_id in (select doc_id from labels)")
add("join_anti", lambda t: t("documents", "doc_id").join(t("labels"), "doc_id", "left_anti"), "select doc_id from documents where doc_id not in (select doc_id from labels)")
add("join_nested_loop", lambda t: t("nation", "n_nationkey").join(F.broadcast(t("region", "r_regionkey")), _c("n_nationkey") % 7 < _c("r_regionkey")), "select n_nationkey, r_regionkey from nation join region on n_nationkey % 7 < r_regionkey")
add("join_range", lambda t: readers.range_join(t("orders").select("o_orderkey", _c("o_totalprice").alias("x")), t("part").select("p_partkey", (_c("p_retailprice") * 10).alias("low"), (_c("p_retailprice") * 10 + 3).alias("high")), 500.0).groupBy("p_partkey").agg(F.count("*").alias("n")), "select p_partkey, count(*) as n from orders join part on o_totalprice >= p_retailprice * 10 and o_totalprice < p_retailprice * 10 + 3 group by 1")
_view = lambda t, k: t("events", "event_id", "user_id", "ts", "event_type").where(f"event_type = '{k}'")
add("join_interval", lambda t: _view(t, "view").alias("v").join(_view(t, "purchase").alias("p"), F.expr("v.user_id = p.user_id and p.ts >= v.ts and p.ts <= v.ts + interval 1 day")).select(_c("v.event_id").alias("v"), _c("p.event_id").alias("p")), "select v.event_id as v, p.event_id as p from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 day")
add("join_asof", lambda t: readers.asof(t("events", "event_id", "user_id", "ts", "event_type"), "user_id", ["ts", "event_id"], F.when(_c("event_type") == "purchase", _c("event_id"))), "select event_id, last_value(case when event_type = 'purchase' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows unbounded preceding) as last from events")
add("join_cross", lambda t: t("region", "r_regionkey").crossJoin(F.broadcast(t("region").select(_c("r_regionkey").alias("b")))), "select a.r_regionkey, b.r_regionkey as b from region a, region b")
add("join_star", lambda t: agg_n(t("lineitem", "l_orderkey").join(t("orders", "o_orderkey", "o_custkey"), _c("l_orderkey") == _c("o_orderkey")).join(t("customer", "c_custkey", "c_nationkey"), _c("o_custkey") == _c("c_custkey")).join(F.broadcast(t("nation", "n_nationkey", "n_regionkey")), _c("c_nationkey") == _c("n_nationkey")).join(F.broadcast(t("region", "r_regionkey", "r_name")), _c("n_regionkey") == _c("r_regionkey")), "r_name"), "select r_name, count(*) as n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1")

# aggregates
add("agg_hash", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_partkey").alias("k"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high")), "select l_returnflag, count(*) as n, sum(l_partkey)::bigint as k, min(l_quantity) as low, max(l_quantity) as high from lineitem group by 1")
add("agg_two_level", lambda t: t("lineitem").withColumn("seg", F.expr("l_orderkey div 100")).groupBy("l_returnflag", "seg").agg(F.sum("l_partkey").alias("k")).groupBy("l_returnflag").agg(F.sum("k").alias("k"), F.count("*").alias("segs")), "select l_returnflag, sum(l_partkey)::bigint as k, count(distinct l_orderkey // 100) as segs from lineitem group by 1")
add("agg_sort", lambda t: t("events").groupBy("event_type").agg(F.sort_array(F.collect_list("event_id")).alias("ids")).select("event_type", _c("ids")[0].alias("first"), F.size("ids").cast("long").alias("n")), "select event_type, min(event_id) as first, count(*) as n from events group by 1")
add("agg_distinct", lambda t: t("orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("n")), "select o_orderstatus, count(distinct o_custkey) as n from orders group by 1")
add("agg_filter", lambda t: t("orders").groupBy("o_orderpriority").agg(F.sum(F.when(_c("o_orderstatus") == "O", 1).otherwise(0)).alias("open")), "select o_orderpriority, count(*) filter (where o_orderstatus = 'O') as open from orders group by 1")
for _name in ("cube", "rollup"):
    add(f"agg_{_name}", lambda t, k=_name: getattr(t("lineitem"), k)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), f"select l_returnflag, l_linestatus, count(*) as n from lineitem group by {_name} (l_returnflag, l_linestatus)")
add("agg_grouping_sets", lambda t: t("lineitem").sparkSession.sql("select l_returnflag, l_linestatus, count(*) as n from {df} group by grouping sets ((l_returnflag), (l_linestatus), ())", df=t("lineitem")), "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
add("agg_pivot", lambda t: t("events").withColumn("day", F.to_date("ts")).groupBy("day").pivot("event_type", ["purchase", "view"]).count().na.fill(0).select("day", "purchase", "view"), "select ts::date as day, count(*) filter (where event_type = 'purchase') as purchase, count(*) filter (where event_type = 'view') as view from events group by 1")
add("agg_unpivot", lambda t: t("orders", "o_orderkey", "o_custkey").unpivot(["o_orderkey"], ["o_custkey"], "k", "v"), "select o_orderkey, 'o_custkey' as k, o_custkey as v from orders")
_round = lambda df, *cs: df.select(*[F.round(x, 6).alias(x) if x in cs else _c(x) for x in df.columns])
add("agg_moments", lambda t: _round(t("lineitem").groupBy("l_returnflag").agg(F.var_samp("l_quantity").alias("v"), F.avg("l_quantity").alias("m")), "v", "m"), "select l_returnflag, round(var_samp(l_quantity), 6) as v, round(avg(l_quantity), 6) as m from lineitem group by 1")
add("agg_corr", lambda t: t("lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r")), "select round(corr(l_quantity, l_extendedprice), 6) as r from lineitem")
add("agg_regr", lambda t: t("lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("b")), "select round(regr_slope(l_extendedprice, l_quantity), 4) as b from lineitem")
add("agg_approx_distinct", lambda t: t("events").agg((F.abs(F.approx_count_distinct("user_id") - F.countDistinct("user_id")) < 0.15 * F.countDistinct("user_id")).alias("near")), "select true as near")
add("agg_percentile_approx", lambda t: t("lineitem").agg(F.percentile_approx("l_quantity", 0.5, 100_000).alias("q")), "select quantile_disc(l_quantity, 0.5) as q from lineitem")
add("agg_sketch", lambda t: t("events").agg((F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("user_id")) - F.countDistinct("user_id")) < 0.1 * F.countDistinct("user_id")).alias("near")), "select true as near")
add("agg_percentile_exact", lambda t: t("orders").agg(F.round(F.percentile("o_totalprice", F.lit(0.9)), 4).alias("q")), "select round(quantile_cont(o_totalprice, 0.9), 4) as q from orders")
add("agg_having", lambda t: agg_n(t("orders"), "o_custkey").where("n > 15"), "select o_custkey, count(*) as n from orders group by 1 having count(*) > 15")
add("agg_mode", lambda t: agg_n(t("events"), "event_type").orderBy(F.desc("n"), "event_type").limit(1), "select event_type, count(*) as n from events group by 1 order by n desc, event_type limit 1")

# windows
_by = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")  # noqa: E731  needs a session
_WIN = "over (partition by user_id order by ts, event_id)"
for _name, _fn, _sql in (("row_number", lambda: F.row_number(), "row_number()"), ("rank", lambda: F.rank(), "rank()"), ("dense_rank", lambda: F.dense_rank(), "dense_rank()"), ("ntile", lambda: F.ntile(4), "ntile(4)")):
    add(f"win_{_name}", lambda t, f=_fn: t("events").select("event_id", f().over(_by()).cast("long").alias("w")), f"select event_id, cast({_sql} {_WIN} as bigint) as w from events")
add("win_percent_rank", lambda t: t("events").select("event_id", F.round(F.percent_rank().over(_by()), 6).alias("w")), f"select event_id, round(percent_rank() {_WIN}, 6) as w from events")
add("win_lag_lead", lambda t: t("events").select("event_id", F.lag("event_id").over(_by()).alias("a"), F.lead("event_id").over(_by()).alias("b")), f"select event_id, lag(event_id) {_WIN} as a, lead(event_id) {_WIN} as b from events")
add("win_first_last", lambda t: t("events").select("event_id", F.first("event_id").over(_by()).alias("a"), F.last("event_id").over(_by().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("b")), f"select event_id, first_value(event_id) {_WIN} as a, last_value(event_id) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as b from events")
add("win_running_sum", lambda t: t("events").select("event_id", F.sum("event_id").over(_by().rowsBetween(Window.unboundedPreceding, 0)).alias("w")), "select event_id, sum(event_id) over (partition by user_id order by ts, event_id rows unbounded preceding)::bigint as w from events")
add("win_prefix_interval", lambda t: t("events").select("user_id", "event_id", F.lit(1).alias("w")).withColumn("high", F.sum("w").over(Window.partitionBy("user_id").orderBy("event_id"))).select("event_id", (_c("high") - _c("w")).alias("low"), "high"), "select event_id, high - 1 as low, high from (select event_id, count(*) over (partition by user_id order by event_id rows unbounded preceding) as high from events)")
add("win_moving_rows", lambda t: t("events").select("event_id", F.sum("event_id").over(_by().rowsBetween(-2, 0)).alias("w")), "select event_id, sum(event_id) over (partition by user_id order by ts, event_id rows between 2 preceding and current row)::bigint as w from events")
add("win_moving_range", lambda t: t("orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rangeBetween(-1000, 0)).alias("w")), "select o_orderkey, count(*) over (partition by o_custkey order by o_orderkey range between 1000 preceding and current row) as w from orders")

# sorts
add("sort_total", lambda t: t("orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey"), "select o_orderkey, o_totalprice from orders order by 2 desc, 1")
add("sort_within", lambda t: t("orders", "o_orderkey", "o_custkey").repartition(4, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey"), "select o_orderkey, o_custkey from orders")
add("limit_offset", lambda t: t("orders", "o_orderkey").orderBy("o_orderkey").offset(10).limit(20), "select o_orderkey from orders order by 1 limit 20 offset 10")
add("topk", lambda t: t("orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10), "select o_orderkey, o_totalprice from orders order by 2 desc, 1 limit 10")
add("topk_per_group", lambda t: t("orders", "o_orderkey", "o_orderstatus", "o_totalprice").withColumn("k", F.row_number().over(Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("k <= 3").drop("k"), "select o_orderkey, o_orderstatus, o_totalprice from orders qualify row_number() over (partition by o_orderstatus order by o_totalprice desc, o_orderkey) <= 3")

# sets
_a, _b = (lambda t: t("customer").select(_c("c_nationkey").alias("k"))), (lambda t: t("supplier").select((_c("s_nationkey") + 3).alias("k")))
_sa, _sb = "select c_nationkey as k from customer", "select s_nationkey + 3 as k from supplier"
for _name, _fn, _op in (("union", lambda a, b: a.union(b).distinct(), "union"), ("union_all", lambda a, b: a.unionAll(b), "union all"), ("union_by_name", lambda a, b: a.unionByName(b), "union all by name"), ("intersect", lambda a, b: a.intersect(b), "intersect"), ("intersect_all", lambda a, b: a.intersectAll(b), "intersect all"), ("except", lambda a, b: a.subtract(b), "except"), ("except_all", lambda a, b: a.exceptAll(b), "except all")):
    add(f"set_{_name}", lambda t, f=_fn: f(_a(t), _b(t)), f"({_sa}) {_op} ({_sb})")
add("set_distinct", lambda t: t("events", "event_type").distinct(), "select distinct event_type from events")
add("set_dedup_keys", lambda t: t("events").groupBy("user_id").agg(F.min("event_id").alias("event_id")), "select user_id, min(event_id) as event_id from events group by 1")

# functions
add("fn_string", lambda t: t("pages", "page_id", "url").select("page_id", F.md5("url").alias("h"), F.regexp_extract("url", "//([^/]+)", 1).alias("host"), F.upper(F.substring("url", 1, 5)).alias("up"), F.length("url").cast("long").alias("n"), F.split("url", "/")[2].alias("part")), "select page_id, md5(url) as h, regexp_extract(url, '//([^/]+)', 1) as host, upper(substr(url, 1, 5)) as up, length(url) as n, split(url, '/')[3] as part from pages")
add("fn_date", lambda t: t("orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m"), F.datediff(F.lit("2002-01-01").cast("date"), F.to_date("o_orderdate")).cast("long").alias("d")), "select o_orderkey, year(o_orderdate) as y, date_trunc('month', o_orderdate)::timestamp as m, date_diff('day', o_orderdate::date, date '2002-01-01') as d from orders")
add("fn_math", lambda t: t("lineitem", "l_orderkey", "l_partkey").select(F.expr("l_orderkey div 7").alias("a"), F.expr("pmod(l_partkey, 5)").alias("b"), F.round(F.sqrt(_c("l_partkey")), 6).alias("c"), F.greatest("l_orderkey", "l_partkey").alias("e"), (_c("l_orderkey").cast("decimal(38,0)") * _c("l_partkey")).cast("long").alias("p")), "select l_orderkey // 7 as a, l_partkey % 5 as b, round(sqrt(l_partkey), 6) as c, greatest(l_orderkey, l_partkey) as e, l_orderkey * l_partkey as p from lineitem")
add("fn_array", lambda t: t("embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.element_at("embedding", 1).cast("double").alias("x"), F.aggregate("embedding", F.lit(0).cast("long"), lambda a, x: a + F.floor(x.cast("double") * 256)).alias("s")), "select vec_id, len(embedding) as n, embedding[1]::double as x, list_sum([floor(256 * x::double)::bigint for x in embedding])::bigint as s from embeddings")
add("fn_map", lambda t: t("events").groupBy("user_id").agg(F.map_from_entries(F.collect_set(F.struct("event_type", F.lit(1).alias("one")))).alias("m")).select("user_id", F.size(F.map_filter("m", lambda k, v: k != "view")).cast("long").alias("n")), "select user_id, count(distinct event_type) filter (where event_type <> 'view') as n from events group by 1")
add("fn_json", lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "select event_id, (props->>'$.k')::bigint as k from events")
add("fn_conditional", lambda t: t("documents", "doc_id").join(t("labels"), "doc_id", "left").select("doc_id", F.coalesce("toxic", F.lit(-1)).alias("t"), F.nullif(_c("quality"), F.lit(0)).alias("q")), "select d.doc_id, coalesce(toxic, -1) as t, nullif(quality, 0) as q from documents d left join labels l on d.doc_id = l.doc_id")

# user functions
add("udf_scalar", lambda t: t("region", "r_regionkey").select("r_regionkey", F.round(udfs.t_quantile_udf(_c("r_regionkey") + 2), 3).alias("q")), "select r_regionkey, [9.925, 5.841, 4.604, 4.032, 3.707][r_regionkey + 1]::double as q from region")  # the published table of t quantiles
add("udaf_grouped", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.round(udfs.range_udaf("l_quantity"), 6).alias("r")), "select l_returnflag, round(max(l_quantity) - min(l_quantity), 6) as r from lineitem group by 1")
add("udf_map_arrow", lambda t: t("orders", "o_orderkey").mapInArrow(udfs.doubled, "o_orderkey long"), "select o_orderkey * 2 as o_orderkey from orders")
add("udf_apply_arrow", lambda t: t("orders", "o_orderstatus", "o_orderkey").groupBy("o_orderstatus").applyInArrow(udfs.span, "o_orderstatus string, span long"), "select o_orderstatus, max(o_orderkey) - min(o_orderkey) as span from orders group by 1")
add("udtf_draws", lambda t: udfs.segment_draws(t("lineitem").select(_c("l_linenumber").cast("string").alias("subset")).distinct(), "subset", 20), "select l_linenumber::varchar as subset, i as draw_no, ('0x' || substr(md5(l_linenumber || ':' || i), 1, 13))::bigint as u from (select distinct l_linenumber from lineitem), range(20) t(i)")
