"""Worked examples, exact enumerations and ordering claims of the sampling method and its baselines."""

from itertools import product
from math import sqrt

import pytest
from pyspark.sql import functions as F

from subsetaqp import fixtures as X
from subsetaqp import workloads as W
from subsetaqp.functions.quantiles import chi2_quantile, t_quantile
from subsetaqp.operators import draws, estimators, inclusion, layout, metrics, occurrence_map, segment_size
from subsetaqp.plans.api import approx
from subsetaqp.plans.sql import approx_sql
from subsetaqp.sources.workspace import fresh
from subsetaqp.workloads import MAIL, Case

from .conftest import SF


def test_quantiles_match_published_tables():
    for df, want in ((1, 63.657), (2, 9.925), (5, 4.032), (10, 3.169), (30, 2.750), (120, 2.617)):
        assert abs(t_quantile(df, 0.99) - want) < 6e-4
    for df, want in ((1, 3.841), (10, 18.307), (119, 145.461), (100, 124.342)):
        assert abs(chi2_quantile(df, 0.95) - want) < 6e-4


def test_unbiased_by_enumeration_of_all_draws():
    """Hand case: subtotals (5, 0, 3, 9), matching rows (2, 1, 1, 4)."""
    y, m = (5, 0, 3, 9), (2, 1, 1, 4)
    q = [x / sum(m) for x in m]
    for d, variance in ((2, 22.5), (3, 15.0)):
        mean = mean_sq = mean_var = 0.0
        for s in product(range(4), repeat=d):
            p = 1.0
            for k in s:
                p *= q[k]
            z = [y[k] / q[k] for k in s]
            e = sum(z) / d
            v = sum((x - e) ** 2 for x in z) / (d * (d - 1))
            mean, mean_sq, mean_var = mean + p * e, mean_sq + p * e * e, mean_var + p * v
        assert abs(mean - 17) < 1e-9 and abs(mean_sq - mean * mean - variance) < 1e-9 and abs(mean_var - variance) < 1e-9


def hand(spark):
    """The hand case as rows: 4 segments of 5 rows, k = 1 on the matching ones."""
    y = ((5, [2, 3]), (0, [0]), (3, [3]), (9, [2, 2, 2, 3]))
    rows = [(s, 1, v) for s, (_, vs) in enumerate(y) for v in vs] + [(s, 0, 7) for s, (_, vs) in enumerate(y) for _ in range(5 - len(vs))]
    return spark.createDataFrame(rows, "seg_id long, k int, v long")


def test_estimator_equals_formula(spark):
    rows = hand(spark)
    occ = occurrence_map.build_map(rows, ["k"])
    incl = inclusion.single(occ, "k", "1").select(F.lit("a").alias("subset_id"), "seg_id", "weight")
    drawn = draws.draw_many(incl, 6, "3")
    z = estimators.expanded(drawn, estimators.segment_totals(rows, F.col("k") == 1, {"y": F.col("v")}), ["y"])
    got = estimators.estimate_sum(z, "y").first()
    y, m = (5, 0, 3, 9), (2, 1, 1, 4)
    own = [y[r.seg_id] * 8 / m[r.seg_id] for r in drawn.collect()]
    mean = sum(own) / 6
    bound = t_quantile(5, 0.99) * sqrt(sum((x - mean) ** 2 for x in own) / 30)
    assert abs(got.estimate - mean) < 1e-9 and abs(got.bound - bound) < 1e-6
    count = estimators.estimate_count(z).first()
    assert count.estimate == 8 and count.bound == 0
    ideal = inclusion.ideal_inclusion(rows, F.col("k") == 1, "v").where("weight > 0").select(F.lit("a").alias("subset_id"), "seg_id", "weight")
    z = estimators.expanded(draws.draw_many(ideal, 6, "3"), estimators.segment_totals(rows, F.col("k") == 1, {"y": F.col("v")}), ["y"])
    best = estimators.estimate_sum(z, "y").first()
    assert best.estimate == 17 and best.bound == 0


def test_one_draw_has_no_bound_and_absent_value_no_answer(spark):
    rows = hand(spark)
    occ, segs = occurrence_map.build_map(rows, ["k"]), layout.segment_reference(rows)
    incl = inclusion.single(occ, "k", "1").select(F.lit("a").alias("subset_id"), "seg_id", "weight")
    z = estimators.expanded(draws.draw_many(incl, 1, "3"), estimators.segment_totals(rows, F.col("k") == 1, {"y": F.col("v")}), ["y"])
    assert estimators.estimate_sum(z, "y").first().bound is None
    assert approx(rows, occ, segs).where(k=5).sum("v").run().count() == 0
    assert approx(rows, occ, segs).where(k=1).count().ratio(1.0).run().first().estimate == 8


def test_algebra_of_inclusion(spark):
    occ = X.occurrence(spark, SF, "L3")
    two = [("ship_mode", "MAIL"), ("disc", "5")]
    q = lambda df: {r.seg_id: r.q for r in df.collect()}
    one = q(inclusion.single(occ, *two[0]))
    assert abs(sum(one.values()) - 1) < 1e-9
    true = q(inclusion.true_inclusion(X.layout(spark, SF, "L3"), F.col("ship_mode") == "MAIL"))
    assert one == pytest.approx(true)
    indep = q(inclusion.independent(occ, two))
    assert q(inclusion.dependent(occ, two, ["disc"])) == pytest.approx(indep)
    assert q(inclusion.dependent(occ, two, ["ship_mode", "disc"], reference=True)) == pytest.approx(q(inclusion.dependent(occ, two, ["ship_mode", "disc"])))
    for strategy in ("unpivot", "grouping_sets"):
        rows = occurrence_map.build_map(X.layout(spark, SF, "L3"), ["ship_mode", "tax"], strategy)
        sums = rows.groupBy("column", "seg_id").agg(F.sum("occ").alias("n")).join(X.segments(spark, SF, "L3"), "seg_id")
        assert sums.where("n <> rows").count() == 0


def test_global_rank_is_the_order(spark):
    df = spark.range(1000).select(((F.col("id") * 7919) % 1000).alias("x"))
    got = layout.global_rank(df, ["x"])
    assert got.where("ord <> x + 1").count() == 0 and got.count() == 1000


def test_draws_follow_the_weights(spark):
    incl = spark.createDataFrame([("a", 0, 10), ("a", 1, 0), ("a", 5000, 30), ("b", 3, 1)], "subset_id string, seg_id long, weight long")
    got = {(r.subset_id, r.seg_id): r.n for r in draws.draw_many(incl, 4000, "s").groupBy("subset_id", "seg_id").agg(F.count("*").alias("n")).collect()}
    assert set(got) == {("a", 0), ("a", 5000), ("b", 3)} and got["b", 3] == 4000 and abs(got["a", 0] - 1000) < 120
    assert sorted(map(tuple, draws.draw_window(incl, 50, "s").collect())) == sorted(map(tuple, draws.draw_many(incl, 50, "s").collect()))
    multi = {r.seg_id: r.multiplicity for r in draws.draw_multinomial(incl.where("subset_id = 'a'"), 1000).collect()}
    assert sum(multi.values()) == 1000 and 1 not in multi


def test_orderings_of_the_comparison(spark):
    """Wider bounds for equal-probability blocks, smaller input for skewed storage, dependence wins only where it holds."""
    sf = "/root/testdata/sf0.01"
    ours = W.measured(spark, sf, [Case("m", MAIL, percent=20)]).first()
    coarse = W.estimated(spark, sf, [Case("m", MAIL, percent=20, size=2000)]).first()
    epb = W.epb(spark, sf, Case("m", MAIL, percent=20, size=2000)).first()
    even = W.estimated(spark, sf, [Case("m", MAIL, "L1", percent=20)]).first()
    assert epb.bound > coarse.bound and epb.bound > 3 * ours.bound
    assert ours.input_ratio < even.input_ratio and abs(ours.estimate - ours.exact) <= ours.bound
    from subsetaqp.queries import inclusion_error

    err = {(r.layout, r.predicates, r.mode): r.half_l1 for r in inclusion_error(spark, sf).collect()}
    assert err["D", 2, "dependent"] < err["D", 2, "independent"] and err["L3", 2, "independent"] < err["L3", 2, "dependent"]
    assert err["L3", 2, "independent"] < err["L3", 3, "independent"] < err["L3", 4, "independent"]


def test_intervals_cover(spark):
    """Many seeds at once: each seed is a subset of its own in one job."""
    sf, n = "/root/testdata/sf0.01", 200
    occ = X.occurrence(spark, sf, "L3")
    incl = inclusion.single(occ, "ship_mode", "MAIL").select(F.lit("a").alias("subset_id"), "seg_id", "weight")
    rows = X.layout(spark, sf, "L3")
    totals = estimators.segment_totals(rows, F.col("ship_mode") == "MAIL", {"y": F.col("price_c")})
    drawn = draws.draw_many(incl, 25 * n, "cov").withColumn("subset_id", F.expr("cast(draw_no div 25 as string)"))
    got = estimators.estimate_sum(estimators.expanded(drawn, totals, ["y"]), "y")
    exact = rows.where("ship_mode = 'MAIL'").agg(F.sum("price_c")).first()[0]
    assert got.where((F.col("lower") <= exact) & (F.col("upper") >= exact)).count() >= 0.95 * n


def test_segment_size_model():
    assert [round(segment_size.optimal_segment_size(segment_size.cost_ratio(b), r)) for b in (10, 1000) for r in (0.01, 0.5)] == [9950, 1000, 995, 100]
    best = segment_size.optimal_segment_size(100, 0.01)
    cost = lambda s: segment_size.cost_at_variance(s, 0.01, 100, 1, 1e6, 1, 1e8)
    assert min(range(1, 1000), key=cost) in (int(best), int(best) + 1)
    assert occurrence_map.map_cost(1, 16384 * 8) - 16 * 16384 * 8 == 2_097_184
    assert segment_size.optimal_segment_size(100, 0) == float("inf") and segment_size.optimal_segment_size(100, 1) == 1


def test_map_maintenance(spark):
    rows = X.layout(spark, SF, "E")
    whole = occurrence_map.build_map(rows, ["event_type"])
    parts = occurrence_map.append_map(occurrence_map.build_map(rows.where("seg_id < 4"), ["event_type"]), rows.where("seg_id >= 4"), ["event_type"])
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, parts.collect()))
    nulls = spark.createDataFrame([(0, None), (0, "a"), (1, None)], "seg_id long, c string")
    occ = occurrence_map.build_map(nulls, ["c"])
    assert {(r.value, r.seg_id, r.occ) for r in occ.collect()} == {(None, 0, 1), ("a", 0, 1), (None, 1, 1)}
    assert occurrence_map.lookup(occ, [("c", None)]).count() == 2
    packed = occurrence_map.unpack_map(occurrence_map.pack_map(occ))
    assert sorted(map(str, packed.collect())) == sorted(map(str, occ.collect()))


def test_plan_prunes_drawn_segments(spark):
    path = fresh(spark, "pruned")
    layout.write_segmented(X.layout(spark, SF, "L1", 50).select("seg_id", "price_c"), path, 8)
    drawn = spark.createDataFrame([(9,), (70,), (71,)], "seg_id long")
    for limits in ({}, {"listed": 0}, {"listed": 0, "broadcast_rows": 1}):
        read = layout.read_segments(spark, path, drawn, 8, **limits)
        text = plan(spark, read)
        assert ("dynamicpruning" in text.lower()) == bool(limits) and "CartesianProduct" not in text and "PartitionFilters: []" not in text
        assert {r.seg_id for r in read.select("seg_id").distinct().collect()} == {9, 70, 71}


def plan(spark, df):
    return df._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_estimates_read_drawn_segments_only(spark):
    """Rows that Spark's scans read are the rows of the drawn segments, and the map is read by column."""
    sf = "/root/testdata/sf0.01"
    rows, occ, segs = X.stored(spark, sf, "L3"), X.occurrence(spark, sf, "L3"), X.segments(spark, sf, "L3")
    assert occurrence_map.mapped_columns(occ) == set(X.MAP_COLUMNS["L"])
    assert "PartitionFilters: [isnotnull(column" in plan(spark, occurrence_map.lookup(occ, [("ship_mode", "MAIL")]))
    job = approx(rows, occ, segs).where(ship_mode="MAIL").sum("price_c").ratio(0.1).run()
    assert "PartitionFilters: [seg_block" in plan(spark, job) and "EqualTo(seg_id" in plan(spark, job)
    drawn = draws.draw_segments(approx(rows, occ, segs).where(ship_mode="MAIL").inclusion(), 10, "0")
    own = drawn.select("seg_id").distinct().join(segs, "seg_id").agg(F.sum("rows")).first()[0]
    scanned = [n for n, *_ in metrics.scan_metrics(job)]
    assert own in scanned and max(scanned) == own < 0.1 * rows.rows.count()


def test_grouped_estimates_cover_the_exact_values(spark):
    sf = "/root/testdata/sf0.01"
    table = X.stored(spark, sf, "L3")
    job = lambda: approx(table, X.occurrence(spark, sf, "L3"), X.segments(spark, sf, "L3")).where(ship_mode="MAIL").group_by("returnflag")
    mail = table.rows.where("ship_mode = 'MAIL'").groupBy("returnflag").agg(F.avg("qty").alias("avg"), F.sum("qty").alias("sum"), F.count("*").alias("count"), F.avg((F.col("qty") > 25).cast("int")).alias("share"))
    exact = {r.returnflag: r for r in mail.collect()}
    for own, name in ((job().avg("qty"), "avg"), (job().sum("qty"), "sum"), (job().count(), "count"), (job().proportion("qty > 25"), "share")):
        got = own.ratio(0.6).run().collect()
        assert {r.returnflag for r in got} == set(exact)
        assert all(abs(r.estimate - exact[r.returnflag][name]) <= 1.3 * r.bound + 1e-9 for r in got)
    kept = job().avg("qty").error(0.02).run().collect()
    assert {r.returnflag for r in kept} == set(exact) and all(r.bound <= 0.02 * r.estimate for r in kept)
    with pytest.raises(ValueError):
        job().group_by("estimate")


def test_null_predicates_and_fractional_ratios(spark):
    rows = spark.createDataFrame([(i // 10, None if i % 3 == 0 else "a", i) for i in range(200)], "seg_id long, c string, v long")
    occ, segs = occurrence_map.build_map(rows, ["c"]), layout.segment_reference(rows)
    assert approx(rows, occ, segs).where(c=None).count().ratio(1.0).run().first().estimate == 67
    few, more = (draws.draw_segments(approx(rows, occ, segs).where(c="a").inclusion(), p, "1").count() for p in (0.5, 40.0))
    assert few == 2 < more


def test_draws_reach_their_share_however_skewed(spark):
    """One heavy and many light segments: the expected number of draws is far too low for a seed that misses the heavy one."""
    incl = spark.createDataFrame([("a", 0, 100)] + [("a", i, 1) for i in range(1, 400)], "subset_id string, seg_id long, weight long")
    for seed in map(str, range(6)):
        got = draws.draw_segments(incl, 30, seed).agg(F.sum("weight"), F.max("w_total")).first()
        assert got[0] * 100 >= got[1] * 30
    big = draws.draw_many(incl, 70_000, "s", 10)
    assert big.count() == 70_000 and big.agg(F.min("draw_no"), F.max("draw_no")).first() == (10, 70_009)
    assert sorted(map(tuple, draws.draw_many(incl, 50, "s", spread=False).collect())) == sorted(map(tuple, draws.draw_many(incl, 50, "s").collect()))


def test_stratified_sample_keeps_what_it_says(spark):
    from subsetaqp.operators import baselines

    rows = spark.createDataFrame([(i, None if i % 4 == 0 else "big" if i % 7 else "small") for i in range(3000)], "id long, s string")
    out = baselines.stratified_sample(rows, "s", F.col("id"), 400)
    sizes = {r.s: r.n for r in rows.groupBy("s").agg(F.count("*").alias("n")).collect()}
    got = {r.s: (r.n, r.kept, r.w) for r in out.groupBy("s").agg(F.count("*").alias("n"), F.first("kept").alias("kept"), F.first("weight").alias("w")).collect()}
    assert got == {s: (min(n, 400), min(n, 400), n / min(n, 400)) for s, n in sizes.items()}
    scans = baselines.stratified_sample_by_scans(rows, "s", F.col("id"), 400)
    assert sorted(r.id for r in scans.collect()) == sorted(r.id for r in out.collect())


def test_multinomial_follows_the_weights(spark):
    incl = spark.createDataFrame([("a", i, 1 + i % 5) for i in range(40)], "subset_id string, seg_id long, weight long")
    n, total = 20_000, sum(1 + i % 5 for i in range(40))
    got = {r.seg_id: r.multiplicity for r in draws.draw_multinomial(incl, n).collect()}
    chi2 = sum((got.get(i, 0) - n * (1 + i % 5) / total) ** 2 / (n * (1 + i % 5) / total) for i in range(40))
    assert sum(got.values()) == n and chi2 < chi2_quantile(39, 0.9999)


def test_half_mass_share_by_brute_force(spark):
    occ = [("c", "v", i, n) for i, n in enumerate([9, 1, 5, 5, 5, 2, 1, 1, 1])] + [("c", None, i, 3) for i in range(4)]
    got = {r.value: r.segments for r in metrics.half_mass_share(spark.createDataFrame(occ, "column string, value string, seg_id long, occ long"), 9).collect()}
    for value in ("v", None):
        counts, run, k = sorted((n for _, v, _, n in occ if v == value), reverse=True), 0, 0
        while 2 * run < sum(counts):
            run, k = run + counts[k], k + 1
        assert got[value] == k


def test_builder_and_sql(spark):
    rows, occ, segs = X.layout(spark, SF, "L3"), X.occurrence(spark, SF, "L3"), X.segments(spark, SF, "L3")
    a = approx(rows, occ, segs).where(ship_mode="MAIL").sum("price_c").ratio(0.3).seed("4").run().first()
    tables = {"lineitem": (rows, occ, segs)}
    b = approx_sql(spark, "select sum(price_c) from lineitem where ship_mode = 'MAIL'", tables, ratio=0.3, seed="4").first()
    assert (a.estimate, a.bound) == (b.estimate, b.bound)
    c = approx_sql(spark, "select avg(case when qty > 25 then 1 else 0 end) as p from lineitem where ship_mode = 'MAIL' and disc = 5", tables, ratio=0.5).first()
    assert 0 < c.estimate < 1
    g = approx_sql(spark, "select returnflag, sum(price_c) from lineitem where ship_mode = 'MAIL' group by returnflag", tables, ratio=0.5)
    assert g.count() == 3
    d = approx(rows, occ, segs).where(ship_mode="MAIL", disc=5).dependent("ship_mode", "disc").count().ratio(0.5).run().first()
    assert d.estimate > 0
    for bad in ("select sum(price_c) from lineitem where disc > 3", "select max(price_c) from lineitem", "select 1", "select sum(price_c), count(*) from lineitem"):
        with pytest.raises(ValueError):
            approx_sql(spark, bad, tables)


def test_error_bound_mode_meets_its_bound(spark):
    sf = "/root/testdata/sf0.01"
    rows, occ, segs = X.stored(spark, sf, "L3"), X.occurrence(spark, sf, "L3"), X.segments(spark, sf, "L3")
    r = approx(rows, occ, segs).where(ship_mode="MAIL").sum("price_c").error(0.05).run().first()
    assert r.bound <= 0.05 * r.estimate


def test_metrics(spark):
    df = spark.createDataFrame([(110.0, 100.0, 5.0)], "e double, x double, b double")
    r = df.select(metrics.actual_error(F.col("e"), F.col("x")).alias("a"), metrics.relative_bound(F.col("b"), F.col("x")).alias("r"), metrics.covered(F.lit(95.0), F.lit(99.0), F.col("x")).alias("c")).first()
    assert (round(r.a, 9), r.r, r.c) == (0.1, 0.05, False)


def test_curves_run_every_conjunction_share_and_map():
    from subsetaqp import queries as library

    for cases, first, layout in ((library.W12, 1, "L3"), (library.W13, 4, "R3")):
        wanted = {(k, p, m, v) for k in (1, 2, 3) for p in (10, 20, 40) for m in ((1,) if k == 1 else (1, k)) for v in {c.where[0][1] for c in cases}}
        assert {(len(c.where), c.percent, len(c.weighted), c.where[0][1]) for c in cases} == wanted and len(cases) == len(wanted) == len({c.label for c in cases}) == 45
        assert {c.layout for c in cases} == {layout} and {c.label[:2] for c in cases} == {f"q{k}" for k in range(first, first + 3)}
    assert {(c.layout, c.size, c.percent) for c in library.W8} == {(n, z, p) for n in ("L3", "R3") for z in (100, 1000) for p in (5, 10, 20, 40)}


def test_error_bound_holds_where_top_ups_meet_heavy_segments(spark, monkeypatch):
    """Every top-up asks for too few draws; the answer keeps the bound all the same."""
    from subsetaqp.operators import estimators

    sf = "/root/testdata/sf0.01"
    rows, occ, segs = X.layout(spark, sf, "L3"), X.occurrence(spark, sf, "L3"), X.segments(spark, sf, "L3")
    monkeypatch.setattr(estimators, "draws_for_error", lambda out, *_: out.first().draws + 2)
    exact = rows.where("ship_mode = 'MAIL'").agg(F.sum("price_c").cast("double").alias("y")).first().y
    r = approx(rows, occ, segs).where(ship_mode="MAIL").sum("price_c").error(0.01).run().first()
    assert r.bound <= 0.01 * r.estimate and r.lower <= exact <= r.upper


def test_join_broadcast_hash_broadcasts_no_side_beyond_its_limit(spark, monkeypatch):
    from subsetaqp import queries as library
    from subsetaqp.sources import readers

    run = library.queries()["join_broadcast_hash"]
    auto = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        small = run(spark, SF)
        assert "BroadcastHashJoin" in plan(spark, small)
        want = sorted(small.collect())
        monkeypatch.setattr(readers, "BROADCAST_ROWS", 10, raising=False)
        large = run(spark, SF)
        assert "Broadcast" not in plan(spark, large) and sorted(large.collect()) == want
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", auto)


def test_more_drawn_segments_than_one_scan_lists_are_read_alone(spark, tmp_path):
    rows = spark.range(0, 6400).select("id", F.expr("id div 10").alias("seg_id"))
    layout.write_segmented(rows, str(tmp_path / "many"), 16, 10)
    drawn = spark.range(0, 640, 2).select(F.col("id").alias("seg_id"))  # 320, and every second segment of each directory
    read = layout.read_segments(spark, str(tmp_path / "many"), drawn, 16)
    assert sorted(r.id for r in read.collect()) == [i for i in range(6400) if i // 10 % 2 == 0]
    assert sum(n for n, *_ in metrics.scan_metrics(read)) == 3200


@pytest.mark.parametrize(
    "name, source",
    [
        ("cost_curve", "layout-"),  # built of lineitem
        ("segment_size_table", "lineitem.parquet"),
        ("segment_size_table", "events.parquet"),
        ("storage_cost", "lineitem.parquet"),
        ("udtf_draws", "lineitem.parquet"),
        ("zipf_illustration", "blocks-"),  # counted in a layout of lineitem
    ],
)
def test_query_is_computed_from_a_given_table(spark, name, source):
    from subsetaqp import queries as library

    from .test_oracle import test_query as same_as_sql

    assert any(source in f for f in library.queries()[name](spark, SF).inputFiles())
    same_as_sql(spark, name)
