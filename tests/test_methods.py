"""DataFrame forms against the arithmetic on lists, and the engine's own options."""

import random

import pytest
from pyspark.sql import functions as F

from robust_spread.functions import kernel as K
from robust_spread.operators import baselines, control_chart, exact, measures, outliers, scan, sketch, tune, two_scan, windows
from robust_spread.plans import queries as plans
from robust_spread.sources import tables
from robust_spread.sources.shared import shared_folder
from robust_spread.streaming import running

EXAMPLE = [1.0, 3.0, 3.0, 5.0, 5.0, 6.0, 9.0, 9.0, 10.0]
SF = "/root/testdata/sf0.001"


def frame(spark, values):
    return spark.createDataFrame([(None if v is None else float(v),) for v in values], "x double")


def one(df):
    rows = df.collect()
    assert len(rows) == 1
    return rows[0]


def groups():
    rng = random.Random(3)
    return {
        None: [rng.gauss(5, 2) for _ in range(41)], "one": [7.0], "const": [2.0] * 9, "zero": [0.0] * 5, "mixed": [rng.gauss(0, 3) for _ in range(60)], "neg": [-rng.paretovariate(1) for _ in range(50)],
        "tail": [rng.paretovariate(1) for _ in range(80)], "near": [1000 + rng.gauss(0, 1) for _ in range(33)], "ints": [float(rng.randint(-3, 3)) for _ in range(40)], "odd": [float("nan"), float("inf"), None, 4.0, 4.5, 5.5],
    }


@pytest.fixture(scope="module")
def grouped(spark):
    return spark.createDataFrame([(k, v) for k, vs in groups().items() for v in vs], "g string, x double").repartition(5)


def finite(vs):
    return [v for v in vs if v is not None and abs(v) < float("inf")]


@pytest.mark.parametrize("eps", [0.01, 0.05])
def test_grouped_scans_equal_the_kernel(grouped, eps):
    ones = {r.g: r for r in scan.mad_one_scan(grouped, "x", eps, ["g"]).collect()}
    twos = {r.g: r for r in two_scan.mad_two_scan(grouped, "x", eps, ["g"]).collect()}
    raw = {r.g: r for r in two_scan.mad_two_scan(grouped, "x", eps, ["g"], prune=False).collect()}
    fast = {r.g: r for r in two_scan.mad_two_scan(grouped, "x", eps, ["g"], speculative=4).collect()}
    assert set(ones) == set(twos) == set(groups())
    for k, vs in groups().items():
        vs = finite(vs)
        mad, bound, p, q = K.one_scan(vs, eps)
        assert (ones[k].mad, ones[k].bound) == pytest.approx((mad, bound)) and (ones[k].p_idx, ones[k].q_idx) == (p[1], q[1])
        want = K.two_scan(vs, eps)
        assert (twos[k].mad, twos[k].bound) == pytest.approx(want[:2]) and twos[k].branch == want[2] and twos[k].n == len(vs)
        assert (raw[k].mad, raw[k].bound) == pytest.approx(K.two_scan(vs, eps, prune=False)[:2])
        exact_mad = K.exact(vs)[1]
        assert abs(fast[k].mad - exact_mad) <= fast[k].bound * exact_mad + 1e-12


def test_policies_and_fallback(grouped):
    strict = {r.g: r.branch for r in two_scan.mad_two_scan(grouped, "x", 0.01, ["g"], beta_policy="strict").collect()}
    for k, vs in groups().items():
        assert strict[k] == K.two_scan(finite(vs), 0.01, strict=True)[2]
    kept = {r.g: r for r in two_scan.mad_two_scan(grouped, "x", 0.05, ["g"], fallback="scan1").collect()}
    for k, vs in groups().items():
        mad = K.exact(finite(vs))[1]
        assert abs(kept[k].mad - mad) <= kept[k].bound * mad + 1e-12
    with pytest.raises(ValueError):
        two_scan.mad_two_scan(grouped, "x", 0.01, prune_mode="none")


@pytest.mark.parametrize("name", ["pareto", "norm"])
def test_aligned_zones_keep_the_guarantee(spark, name):
    df = tables.derived(spark, SF, name)
    r, e = one(two_scan.mad_two_scan(df, "x", tables.DERIVED_EPS[name], prune_mode="aligned")), one(exact.exact_mad(df, "x"))
    assert r.bound <= 0.01 and abs(r.mad - e.mad) <= r.bound * e.mad and r.n == e.n


def test_empty_null_and_odd_values(spark):
    assert scan.mad_one_scan(frame(spark, [None, None]), "x", 0.01).collect() == []
    assert two_scan.mad_two_scan(frame(spark, []), "x", 0.01).collect() == []
    assert exact.exact_mad(frame(spark, [None]), "x").collect() == []
    assert exact.exact_mad(frame(spark, []), "x", engine="rank").collect() == []
    assert one(scan.mad_one_scan(frame(spark, [*EXAMPLE, None, float("nan"), float("inf"), -float("inf")]), "x", 0.01)).n == 9
    with pytest.raises(Exception, match="NaN"):
        scan.mad_one_scan(frame(spark, [float("nan")]), "x", 0.01, nonfinite="raise").collect()
    c = one(tables.value_counts(frame(spark, [1, None, float("nan")]), "x"))
    assert (c.n, c.n_null, c.n_nonfinite) == (1, 1, 1)
    with pytest.raises(TypeError):
        tables.as_double(spark.createDataFrame([(True,)], "x boolean"), "x")


def test_sketches_merge_and_collapse(spark):
    whole = sketch.build_sketch(frame(spark, EXAMPLE), "x", 0.01)
    key = lambda s: {(r.sgn, r.idx): r.cnt for r in s.collect()}
    parts = [sketch.build_sketch(frame(spark, EXAMPLE[i::3]), "x", 0.01) for i in range(3)]
    assert key(sketch.merge_sketches(*parts)) == key(sketch.merge_sketches(*parts[::-1])) == key(whole)
    assert key(sketch.collapse(whole, 5)) == {(1, 55): 3, (1, 81): 2, (1, 90): 1, (1, 110): 2, (1, 116): 1}
    negative = sketch.collapse(sketch.build_sketch(frame(spark, [-x for x in EXAMPLE]), "x", 0.01), 5)
    assert key(negative) == {(-1, 0): 1, (-1, 55): 2, (-1, 81): 2, (-1, 90): 1, (-1, 110): 3}
    with pytest.raises(ValueError):
        sketch.merge_sketches(whole, whole, alphas=(0.01, 0.02))


def test_collapsed_sketches_stay_honest(spark):
    for seed in range(6):
        rng = random.Random(seed)
        vs = [rng.gauss(0, 4) + rng.choice((-9, 0, 30)) for _ in range(70)]
        r, e = one(scan.mad_one_scan(frame(spark, vs), "x", 0.02, max_buckets=5)), K.exact(vs)[1]
        assert r.mad_lo <= e <= r.mad_hi and abs(r.mad - e) <= r.bound * e + 1e-9 and r.collapsed


def test_baselines(spark):
    df = tables.load(spark, SF, "lineitem")
    e = one(exact.exact_mad(df, "l_extendedprice"))
    assert one(exact.exact_mad(df, "l_extendedprice", engine="rank")) == e
    for r in (one(baselines.dd_mad(df, "l_extendedprice", 0.01)), *(one(baselines.gk_mad(df, "l_extendedprice", 0.01, engine=g)) for g in ("approx_quantile", "percentile_approx", "summary")), one(baselines.kll_mad(df, "l_extendedprice"))):
        assert abs(r.mad - e.mad) < 0.06 * e.mad
    assert abs(one(baselines.dd_mad(frame(spark, [2] * 10), "x", 0.01)).mad - 0.006281) < 1e-6


def test_rank_summary_keeps_its_error():
    rng = random.Random(1)
    vs = [rng.random() for _ in range(5000)]
    s = baselines.RankSummary(0.01)
    for i in range(0, 5000, 500):
        s.add_sorted(sorted(vs[i : i + 500]))
    got = s.query(0.5)
    assert abs(sorted(vs).index(got) - 2500) <= 0.02 * 5000 * 2 and len(s.entries) < 600


def test_outliers_charts_and_tuning(spark):
    e = tables.events(spark, SF).withColumn("truth", F.col("event_id") % 97 == 0).withColumn("v", F.when(F.col("truth"), F.col("value") + 1000).otherwise(F.col("value")))
    f1 = {s: one(outliers.detection_scores(outliers.k_sigma_outliers(e, "v", 7, s))).f1 for s in outliers.SPREADS}
    assert abs(f1["exact"] - f1["two_scan"]) < 0.05 and f1["exact"] > 0.5
    days = e.withColumn("h", F.date_trunc("day", "ts"))
    limits = control_chart.control_limits(days.filter("ts < '2024-01-16'"), "value", ["h"], "exact")
    chart = control_chart.control_chart(days.filter("ts >= '2024-01-16'").withColumn("value", F.col("value") * 4), "value", ["h"], limits, "exact")
    assert one(control_chart.samples_to_alarm(chart, ["h"])).samples <= 3
    grid = {r.eps: r.branch for r in tune.branches(tables.load(spark, SF, "part"), "p_retailprice", (0.02, 0.0005)).collect()}
    assert grid[0.02] == "c" and grid[0.0005] == "b"
    assert one(tune.choose_eps(tables.load(spark, SF, "part"), "p_retailprice", (0.02, 0.0005), fraction=1)).eps == 0.0005


def test_choose_eps_is_registered_over_the_whole_table(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(plans.tune, "choose_eps", lambda df, *a, **k: seen.append((df.count(), k)) or df)
    plans.QUERIES["q_choose_eps"](spark, SF)
    assert seen == [(tables.load(spark, SF, "part").count(), {"fraction": 1})]


def test_relative_error_edges(spark):
    df = spark.createDataFrame([(0.0, 0.0), (1.0, 0.0), (3.0, 2.0)], "a double, b double")
    assert [r[0] for r in df.select(measures.relative_error(F.col("a"), F.col("b"))).collect()] == [0.0, float("inf"), 0.5]


def test_plans_stay_in_the_engine(spark):
    df = tables.load(spark, SF, "lineitem")
    found = scan.mad_one_scan(df, "l_extendedprice", 0.01, ["l_returnflag"])
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and plan.count("FileScan") == 1 and "l_comment" not in plan and "IsNotNull(l_extendedprice)" in plan
    assert "partial_count" in plan


def test_streams_give_the_batch_sketch_and_go_on(spark, tmp_path):
    e, folder = tables.events(spark, SF), shared_folder(spark, "t")
    src = f"{tmp_path}/in"
    parts = e.orderBy("ts").randomSplit([0.5, 0.5], 3)
    parts[0].coalesce(1).write.parquet(src)
    stream = spark.readStream.schema(e.schema).parquet(src)
    first = one(running.running_mad(stream, "value", 0.01, folder))
    assert first.n == parts[0].count()
    parts[1].coalesce(1).write.mode("append").parquet(src)
    got = one(running.running_mad(spark.readStream.schema(e.schema).parquet(src), "value", 0.01, folder))
    assert got == one(scan.mad_one_scan(e, "value", 0.01))


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    e, src, folder = tables.events(spark, SF), f"{tmp_path}/in", shared_folder(spark, "t")
    e.filter("ts >= '2024-01-05'").coalesce(1).write.parquet(src)
    spec = lambda: running.windowed_mad(spark.readStream.schema(e.schema).parquet(src), "value", 0.01)

    def go():
        q = spec().writeStream.outputMode("append").format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/c").trigger(availableNow=True).start()
        q.awaitTermination()
        return q

    go()
    e.filter("ts < '2024-01-05'").coalesce(1).write.mode("append").parquet(src)
    assert running.dropped_rows(go()) > 0


def test_as_of_and_sessions(spark):
    left = spark.createDataFrame([(1, "2024-01-01 10:00:00"), (2, "2024-01-03 09:00:00"), (3, "2024-01-01 00:30:00")], "id int, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    right = spark.createDataFrame([("2024-01-01 01:00:00", 5.0), ("2024-01-01 12:00:00", 6.0)], "ts string, lim double").withColumn("ts", F.col("ts").cast("timestamp"))
    assert {r.id: r.lim for r in windows.as_of(left, right, "ts", ["lim"]).collect()} == {1: 5.0, 2: 6.0, 3: None}


def test_types(spark):
    df = spark.sql("SELECT DATE'2024-01-02' AS d, CAST(3.5 AS DECIMAL(9,2)) AS m, INTERVAL '1 02:00:00' DAY TO SECOND AS i, 7 AS n")
    row = df.select(tables.as_double(df, "d", "2024-01-01").alias("d"), tables.as_double(df, "m").alias("m"), tables.as_double(df, "i").alias("i"), tables.as_double(df, "n").alias("n")).first()
    assert tuple(row) == (86400.0, 3.5, 93600.0, 7.0)


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_files_of_other_kinds(spark, tmp_path, kind):
    e = tables.events(spark, SF).select("event_id", "value")
    path = f"{tmp_path}/{kind}"
    e.write.format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
    back = tables.read_any(spark, path, kind, "event_id long, value double", **({"header": "true"} if kind == "csv" else {}))
    assert one(scan.mad_one_scan(back, "value", 0.01)) == one(scan.mad_one_scan(e, "value", 0.01))
