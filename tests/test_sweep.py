"""Studies on many values: exact medians by narrowing, two scans of several accuracies at once, sets beyond any bucket limit."""

import glob
import os
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from robust_spread.functions import kernel as K
from robust_spread.operators import exact, sweep, two_scan
from robust_spread.plans import queries as plans
from robust_spread.plans import studies
from robust_spread.sources.tables import normalise

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def groups():
    rng = random.Random(1)
    return {
        None: [rng.gauss(5, 2) for _ in range(4001)], "one": [7.0], "const": [2.0] * 9, "zero": [0.0] * 5, "mixed": [rng.gauss(0, 3) for _ in range(600)], "neg": [-rng.paretovariate(1) for _ in range(500)], "near": [1000 + 1e-9 * rng.randrange(40000) for _ in range(3001)],
        "wide": [rng.choice([-1, 1]) * 10 ** rng.uniform(-300, 300) for _ in range(301)], "ints": [float(rng.randint(-3, 3)) for _ in range(400)], "odd": [float("nan"), float("inf"), 4.0, 4.5, 5.5], "none": [float("nan")],
    }


@pytest.fixture(scope="module")
def values(spark, groups):
    return spark.createDataFrame([(k, v) for k, vs in groups.items() for v in vs], "g string, x double").repartition(5)


def finite(groups):
    return {k: f for k, vs in groups.items() if (f := [v for v in vs if abs(v) < float("inf")])}


@pytest.mark.parametrize("share", [0.0, 0.125, 1.0])
def test_narrowing_is_exact(values, groups, monkeypatch, share):
    monkeypatch.setattr(exact, "FEW", share)
    monkeypatch.setattr(exact, "CELLS", 16)
    rows = normalise(values, "x", ["g"])
    got = {r.k0: (r.n, r.median, r.mad) for r in exact.by_narrowing(rows).collect()}
    assert got == {k: (len(vs), *K.exact(vs)) for k, vs in finite(groups).items()}
    assert exact.exact_mad(values.filter("g = 'none'"), "x", engine="narrow").collect() == []
    (whole,) = exact.exact_mad(values.filter("g = 'near'"), "x", engine="narrow").collect()
    assert (whole["median"], whole["mad"]) == K.exact(groups["near"])


def test_scans_of_several_accuracies_equal_single_ones(values):
    grid = (0.05, 0.01, 0.001)
    rows = normalise(values, "x", ["g"])
    got = {(r.eps, r.k0): r for r in sweep.two_scans(rows, sweep.count_cells(rows, grid), grid).collect()}
    for eps in grid:
        for r in two_scan.mad_two_scan(values, "x", eps, ["g"]).collect():
            g = got.pop((eps, r.g))
            assert (g.n, g.branch, g.buckets) == (r.n, r.branch, r.buckets) and (g.mad, g.bound) == pytest.approx((r.mad, r.bound), rel=1e-9)
    assert not got


@pytest.mark.parametrize("name", ["q_scalability", "q_vary_eps", "q_stream_against_batch", "q_compare_methods"])
def test_studies_keep_no_map_of_all_values(spark, monkeypatch, name):
    """An aggregate whose buffer has every distinct value of a group fills an executor at a gigabyte."""
    monkeypatch.setattr(exact, "_median", lambda *_: pytest.fail("a map of all distinct values"))
    plans.QUERIES[name](spark, SF)


def test_comparison_has_no_limit_on_buckets(spark, tmp_path, monkeypatch):
    """A set that takes more buckets than SETS states gives what the SQL gives."""
    for f in glob.glob(f"{SF}/*.parquet"):
        if "customer" not in f:
            os.symlink(f, tmp_path / os.path.basename(f))
    wide = spark.range(3000).select(F.col("id").alias("c_custkey"), F.exp((F.col("id") - 1500) * 0.013 + 0.001).alias("c_acctbal"))
    wide.coalesce(1).write.parquet(f"{tmp_path}/customer.parquet")
    monkeypatch.setattr(studies, "SETS", {"acctbal": studies.SETS["acctbal"]})
    found = plans.QUERIES["q_compare_methods"](spark, str(tmp_path))
    got = {tuple(r) for r in found.select("method", "buckets").collect()}
    con = duckdb.connect()
    con.execute(f"CREATE VIEW customer AS SELECT * FROM '{tmp_path}/customer.parquet/*.parquet'")
    want = set(con.execute(f"SELECT method, buckets FROM ({studies._method_sql(0.01, ['acctbal'])})").fetchall())
    assert got == want and max(b for _, b in got if b) > 1024
