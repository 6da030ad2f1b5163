"""Every library query with SQL against DuckDB on the smallest tables (a sample by default; ORACLE_ALL=1 for all)."""

import math
import os

import duckdb
import pytest

from subsetaqp import queries as library

from .conftest import SF

SOME = ["occ_build", "occ_grouping_sets", "occ_evenness_l3", "incl_indep3", "incl_dep3", "draws_sequential", "est_sum", "draws_fixed", "est_avg_ratio", "est_grouped", "est_grouped_avg", "error_bound_held", "scan_metrics", "half_mass_share_l3", "w5_sum_modes", "w11_one_subset", "stream_watermark", "epb_sum", "off_stratified_q2", "boot_ratio", "join_asof", "join_range", "agg_cube", "stream_map", "stream_session", "splits_locality"]
NAMES = sorted(library.oracle_sql()) if os.environ.get("ORACLE_ALL") else SOME


def canonical(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return None
    if hasattr(v, "isoformat"):
        return str(v)
    return float(v) if type(v).__name__ in ("Decimal", "int", "float") else v


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"create view {f[:-8]} as select * from read_parquet('{SF}/{f}')")
    df = library.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(canonical(r[c]) for c in cols) for r in df.collect()), key=repr)
    result = con.execute(library.oracle_sql()[name])
    names = [d[0] for d in result.description]
    assert sorted(names) == cols
    want = sorted((tuple(canonical(r[names.index(c)]) for c in cols) for r in result.fetchall()), key=repr)
    assert len(got) == len(want)
    for a, b in zip(got, want):
        assert a == pytest.approx(b, rel=1e-9, abs=1e-9) if all(isinstance(x, float) for x in (*a, *b)) else a == b
