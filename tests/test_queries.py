"""Every registered query of the methods against its SQL in DuckDB, on the smallest tables."""

import glob
import math
import os

import duckdb
import pytest

from robust_spread.plans import queries as plans
from robust_spread.plans import studies  # noqa: F401

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


def plain(v):
    if v is None:
        return "null"
    if isinstance(v, float) or hasattr(v, "as_tuple"):
        v = float(v)
        return str(v) if math.isinf(v) or math.isnan(v) else f"{v:.4f}"
    return str(v) if isinstance(v, (bool, str)) else (f"{float(v):.4f}" if isinstance(v, int) else str(v))


@pytest.mark.parametrize("name", sorted(plans.SQL))
def test_query_equals_sql(spark, duck, name):
    df = plans.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = duck.execute(plans.SQL[name])
    names = [c[0] for c in cur.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    want = sorted(tuple(plain(r[i]) for i in at) for r in cur.fetchall())
    assert sorted(tuple(plain(v) for v in r) for r in df.select(*cols).collect()) == want
