"""Every query with SQL is held against DuckDB on the small tables where its SQL holds at any size."""

import glob
import os

import duckdb
import pytest

from reachcover.plans import catalog

#: SQL of these unrolls as many steps as the catalogue needs at another scale factor.
OTHER_SCALE = {"cover_min_gain", "cover_near_w2", "coreset_two_round_l16", "im_minimize_seeds_w2"}
FAST = [n for n in sorted(catalog.SQL) if n not in OTHER_SCALE and not n.startswith(("rr_relational", "x_"))]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return con


def plain(v):
    if v is None or v != v:
        return None
    if isinstance(v, bool) or type(v).__name__ == "bool_":
        return bool(v)
    if isinstance(v, str):
        return v
    return round(float(v), 6)


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf, duck, name):
    df = catalog.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    res = duck.execute(catalog.SQL[name])
    names = [c[0] for c in res.description]
    want = sorted(repr([plain(r[names.index(c)]) for c in cols]) for r in res.fetchall())
    assert sorted(names) == cols and got == want
