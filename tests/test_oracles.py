"""Every query with SQL against DuckDB on the small tables."""

import os

import duckdb
import pytest

import loadlens.plans.queries as plans

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"create view {f.removesuffix('.parquet')} as select * from '{SF}/{f}'")
    return con


@pytest.mark.parametrize("name", sorted(plans.QUERIES))
def test_query(spark, duck, name):
    got = plans.QUERIES[name](spark, SF).toPandas()
    if name not in plans.SQL:
        # an approximate answer has rows, and a difference of two answers no more than one of them
        few = got if name != "exact_except_binned" else plans.QUERIES["binned_sliding_median"](spark, SF).toPandas()
        assert 0 < len(few) and len(got) <= len(few) and len(got.columns)
        errors = [c for c in got.columns if c in ("rel_err", "mean_rel_err")]
        assert all((got[c].dropna() >= 0).all() for c in errors)
        return
    want = duck.sql(plans.SQL[name]).df()
    cols = sorted(want.columns)
    assert cols == sorted(got.columns)
    a, b = (x[cols].sort_values(cols).reset_index(drop=True) for x in (want, got))
    assert len(a) == len(b)
    for c in cols:
        same = (a[c] == b[c]) | (a[c].isna() & b[c].isna())
        if a[c].dtype.kind == "f":
            same |= (a[c].astype(float) - b[c].astype(float)).abs() <= 1e-6
        assert same.all(), (c, a[~same].head(3), b[~same].head(3))
