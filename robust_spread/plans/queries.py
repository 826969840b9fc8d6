"""The registered queries over the given tables, each next to its SQL. Sums and estimates are rounded alike on both sides."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernel import alpha_of, ln_gamma
from ..functions.sqlapi import register_sql
from ..operators import baselines, control_chart, exact, measures, outliers, scan, sketch, tune, two_scan, windows
from ..sources import tables as tb
from ..sources.shared import shared_folder, written
from ..sources.tables import DERIVED, DERIVED_EPS, load
from ..streaming import running
from . import sql as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: name: (table, SQL of the value, accuracy). The SQL is the same for Spark and DuckDB.
COLUMNS = {
    "price": ("lineitem", "l_extendedprice", 0.01), "quantity": ("lineitem", "l_quantity", 0.01), "discount": ("lineitem", "l_discount", 0.01), "totalprice": ("orders", "o_totalprice", 0.01),
    "acctbal": ("customer", "c_acctbal", 0.01), "supplier_bal": ("supplier", "s_acctbal", 0.01), "value": ("events", "value", 0.01), "value_shifted": ("events", "value - 50", 0.01), "n_chars": ("documents", "n_chars", 0.01),
    "retailprice": ("part", "p_retailprice", 0.01), "retailprice_fine": ("part", "p_retailprice", 0.001), "quality": ("labels", "quality", 0.01), "toxic": ("labels", "toxic", 0.01),
    "pareto": ("lineitem", DERIVED["pareto"], 0.01), "norm": ("lineitem", DERIVED["norm"], 0.003), "central": ("lineitem", DERIVED["central"], 0.0001), "constant": ("lineitem", DERIVED["constant"], 0.01),
}
#: name: (table, value, keys, accuracy).
GROUPED = {
    "by_flag": ("lineitem", "l_extendedprice", ["l_returnflag"], 0.01), "by_event_type": ("events", "value - 50", ["event_type"], 0.01), "by_part_type": ("part", "p_retailprice", ["p_type"], 0.003),
    "by_nation_key": ("customer", "c_acctbal", ["c_nationkey"], 0.01), "by_status": ("orders", "o_totalprice", ["o_orderstatus"], 0.01), "by_flag_status": ("lineitem", "l_quantity", ["l_returnflag", "l_linestatus"], 0.01),
}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql.replace("0.5D", "0.5").replace("0.0015D", "0.0015").replace("2.0D", "2.0")
        return f

    return put


def r(c: str, digits: int = 4):
    return F.round(c, digits).alias(c)


def column(spark: SparkSession, d: str, name: str) -> DataFrame:
    table, v, _ = COLUMNS[name]
    return load(spark, d, table).selectExpr(f"CAST({v} AS DOUBLE) AS v")


def rows_of(name: str) -> str:
    return S.table_of(COLUMNS[name][0], v=COLUMNS[name][1])


# --- exact, sketches -------------------------------------------------------------------------------------------------
for _name, _median, _quantile in (("q_exact_mad_lower", "lower", "quantile_disc(v, 0.5)"), ("q_exact_mad_interp", "interpolated", "quantile_cont(v, 0.5)")):

    @query(_name, f"WITH {S.exact_ctes(S.table_of('lineitem', ['l_returnflag'], v='l_extendedprice'), ['l_returnflag'], 'x', _quantile)} SELECT k0 AS l_returnflag, n, round(median, 4) AS median, round(mad, 4) AS mad FROM x")
    def _exact(spark, d, median=_median):
        return exact.exact_mad(load(spark, d, "lineitem"), "l_extendedprice", ["l_returnflag"], median).select("l_returnflag", "n", r("median"), r("mad"))


@query("q_exact_mad_rank", f"WITH {S.exact_ctes(rows_of('price'), [], 'x')} SELECT n, round(median, 4) AS median, round(mad, 4) AS mad FROM x")
def q_exact_mad_rank(spark, d):
    return exact.exact_mad(load(spark, d, "lineitem"), "l_extendedprice", engine="rank").select("n", r("median"), r("mad"))


@query("q_exact_small_groups", f"WITH {S.exact_ctes(S.table_of('orders', ['o_custkey'], v='o_totalprice'), ['o_custkey'], 'x')} SELECT k0 AS o_custkey, n, round(median, 4) AS median, round(mad, 4) AS mad FROM x WHERE n <= 12")
def q_exact_small_groups(spark, d):
    return exact.exact_small_groups(load(spark, d, "orders"), "o_totalprice", ["o_custkey"], 12).select("o_custkey", "n", r("median"), r("mad"))


_MIXED = S.table_of("part", ["p_type", "p_brand"], v="p_size")


@query("q_mad_mixed", f"WITH {S.exact_ctes(_MIXED, ['p_type', 'p_brand'], 'e')}, {S.two_scan_ctes(_MIXED, ['p_type', 'p_brand'], 0.05, 't')} SELECT e.k0 AS p_type, e.k1 AS p_brand, e.n, round(CASE WHEN e.n <= 12 THEN e.mad ELSE t.mad END, 4) AS mad, round(CASE WHEN e.n <= 12 THEN 0.0 ELSE t.bound END, 6) AS bound, CASE WHEN e.n <= 12 THEN 'x' ELSE t.branch END AS branch FROM e JOIN t ON {S.same(['p_type', 'p_brand'], 'e', 't')}")
def q_mad_mixed(spark, d):
    found = two_scan.mad_mixed(load(spark, d, "part"), "p_size", 0.05, ["p_type", "p_brand"], 12)
    return found.select("p_type", "p_brand", "n", r("mad"), r("bound", 6), "branch")


_FLAG = S.table_of("lineitem", ["l_returnflag"], v="l_extendedprice")
_SKETCH = S.sketch_sql(f"({_FLAG})", ["l_returnflag"], repr(ln_gamma(0.01)))


@query("q_sketch_buckets", f"SELECT k0 AS l_returnflag, sgn, idx, cnt FROM ({_SKETCH})")
def q_sketch_buckets(spark, d):
    return sketch.build_sketch(load(spark, d, "lineitem"), "l_extendedprice", 0.01, ["l_returnflag"]).select(F.col("k0").alias("l_returnflag"), "sgn", "idx", "cnt")


@query("q_sketch_merge", f"SELECT sgn, idx, cnt FROM ({S.sketch_sql('(' + rows_of('price') + ')', [], repr(ln_gamma(0.01)))})")
def q_sketch_merge(spark, d):
    lines = load(spark, d, "lineitem")
    parts = [sketch.build_sketch(lines.filter(c), "l_extendedprice", 0.01) for c in ("l_linestatus = 'O'", "l_linestatus <> 'O'")]
    return sketch.merge_sketches(*parts, alphas=(0.01, 0.01)).select("sgn", "idx", "cnt")


_BAL = S.sketch_sql("(" + S.table_of("customer", v="c_acctbal") + ")", [], repr(ln_gamma(0.01)))
_FOLD = f"""WITH s AS ({_BAL}), r AS (SELECT *, row_number() OVER (PARTITION BY sgn ORDER BY sgn * idx DESC) AS rn FROM s),
f AS (SELECT *, max(CASE WHEN rn = 64 THEN idx END) OVER (PARTITION BY sgn) AS last FROM r)
SELECT sgn, CASE WHEN rn > 64 THEN last ELSE idx END AS i, sum(cnt) AS cnt, CASE WHEN sgn < 0 THEN max(idx) ELSE min(idx) END AS far FROM f GROUP BY sgn, i"""


@query("q_sketch_collapse", f"SELECT sgn, i AS idx, far, cnt FROM ({_FOLD})")
def q_sketch_collapse(spark, d):
    return sketch.build_sketch(load(spark, d, "customer"), "c_acctbal", 0.01, max_buckets=64)


@query("q_sketch_size", f"SELECT k0 AS l_returnflag, count(*) AS buckets, 40 + 12 * count(*) AS bytes FROM ({_SKETCH}) GROUP BY ALL")
def q_sketch_size(spark, d):
    return sketch.sketch_size(sketch.build_sketch(load(spark, d, "lineitem"), "l_extendedprice", 0.01, ["l_returnflag"])).withColumnRenamed("k0", "l_returnflag")


@query("q_sketch_nested", f"SELECT sgn, CAST(ceil(idx / 8.0) AS BIGINT) AS idx, sum(cnt) AS cnt FROM ({S.sketch_sql('(' + rows_of('value_shifted') + ')', [], repr(ln_gamma(0.01) / 8))}) GROUP BY ALL")
def q_sketch_nested(spark, d):
    fine = sketch.bucket_counts(column(spark, d, "value_shifted"), F.lit(ln_gamma(0.01) / 8))
    return sketch.nested(fine, 8).select("sgn", "idx", "cnt")


_EV = S.sketch_sql("(" + S.table_of("events", v="value") + ")", [], repr(ln_gamma(0.01)))


@query("q_median_bucket", f"WITH k AS ({_EV}), {S.finish_ctes('k', [], 'x')} SELECT n, p_sgn, p_idx, round(plo, 4) AS p_lo, round(phi, 4) AS p_hi FROM x")
def q_median_bucket(spark, d):
    return scan.median_bucket(sketch.build_sketch(load(spark, d, "events"), "value", 0.01), 0.01).select("n", "p_sgn", "p_idx", r("p_lo"), r("p_hi"))


@query("q_sketch_quantiles", f"""WITH s AS ({_EV}), u AS (SELECT *, sum(cnt) OVER (ORDER BY sgn, sgn * idx) AS upto, sum(cnt) OVER () AS n FROM s)
SELECT q, round(CASE WHEN sgn = 0 THEN 0.0 ELSE sgn * 2 * exp(idx * g) / (exp(g) + 1) END, 4) AS value FROM u, (VALUES (0.25::DOUBLE), (0.5), (0.75)) AS t(q) WHERE upto >= ceil(q * n) AND upto - cnt < ceil(q * n)""")
def q_sketch_quantiles(spark, d):
    return sketch.sketch_quantiles(sketch.build_sketch(load(spark, d, "events"), "value", 0.01), [0.25, 0.5, 0.75], 0.01).select("q", r("value"))


@query("q_histogram", """WITH e AS (SELECT min(l_extendedprice) AS a, max(l_extendedprice) AS b FROM lineitem)
SELECT CAST(least(20, floor((l_extendedprice - a) / ((b - a) / 20)) + 1) AS INT) AS bin, round(min(a + (b - a) / 20 * (least(20, floor((l_extendedprice - a) / ((b - a) / 20)) + 1) - 1)), 4) AS low, count(*) AS n FROM lineitem, e GROUP BY 1""")
def q_histogram(spark, d):
    return sketch.histogram_equal_width(load(spark, d, "lineitem"), "l_extendedprice", 20).select("bin", r("low"), "n")


# --- one scan and two scans, every column and every grouping ---------------------------------------------------------
def one_scan_columns() -> list:
    return ["n", r("mad"), r("bound", 6), r("mad_lo"), r("mad_hi"), "p_sgn", "p_idx", "q_sgn", "q_idx", "buckets"]



ONE_SQL = "n, round(mad, 4) AS mad, round(bound, 6) AS bound, round(mad_lo, 4) AS mad_lo, round(mad_hi, 4) AS mad_hi, p_sgn, p_idx, q_sgn, q_idx, buckets"
def two_scan_columns() -> list:
    return ["n", r("mad"), r("bound", 6), "branch", "buckets"]



TWO_SQL = "n, round(mad, 4) AS mad, round(bound, 6) AS bound, branch, buckets"

for _name, (_, _, _eps) in COLUMNS.items():

    @query(f"q_one_scan_{_name}", f"WITH {S.one_scan_ctes(rows_of(_name), [], _eps, 'x')} SELECT {ONE_SQL} FROM x")
    def _one(spark, d, name=_name, eps=_eps):
        return scan.mad_one_scan(column(spark, d, name), "v", eps).select(*one_scan_columns())

    @query(f"q_two_scan_{_name}", f"WITH {S.two_scan_ctes(rows_of(_name), [], _eps, 'x')} SELECT {TWO_SQL} FROM x")
    def _two(spark, d, name=_name, eps=_eps):
        return two_scan.mad_two_scan(column(spark, d, name), "v", eps).select(*two_scan_columns())


for _name, (_t, _v, _by, _eps) in GROUPED.items():

    @query(f"q_one_scan_{_name}", f"WITH {S.one_scan_ctes(S.table_of(_t, _by, v=_v), _by, _eps, 'x')} SELECT {S.named_keys(_by)}{ONE_SQL} FROM x")
    def _one_by(spark, d, t=_t, v=_v, by=_by, eps=_eps):
        return scan.mad_one_scan(load(spark, d, t).selectExpr(*by, f"CAST({v} AS DOUBLE) AS v"), "v", eps, by).select(*by, *one_scan_columns())

    @query(f"q_two_scan_{_name}", f"WITH {S.two_scan_ctes(S.table_of(_t, _by, v=_v), _by, _eps, 'x')} SELECT {S.named_keys(_by)}{TWO_SQL} FROM x")
    def _two_by(spark, d, t=_t, v=_v, by=_by, eps=_eps):
        return two_scan.mad_two_scan(load(spark, d, t).selectExpr(*by, f"CAST({v} AS DOUBLE) AS v"), "v", eps, by).select(*by, *two_scan_columns())


_EMB = "SELECT 1 AS k0, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings"


@query("q_one_scan_embeddings", f"WITH {S.one_scan_ctes(_EMB, [], 0.01, 'x')} SELECT {ONE_SQL} FROM x")
def q_one_scan_embeddings(spark, d):
    return scan.mad_one_scan(load(spark, d, "embeddings").select(F.explode("embedding").alias("v")), "v", 0.01).select(*one_scan_columns())


@query("q_two_scan_embeddings", f"WITH {S.two_scan_ctes(_EMB, [], 0.01, 'x')} SELECT {TWO_SQL} FROM x")
def q_two_scan_embeddings(spark, d):
    return two_scan.mad_two_scan(load(spark, d, "embeddings").select(F.explode("embedding").alias("v")), "v", 0.01).select(*two_scan_columns())


@query("q_one_scan_bracket", f"WITH {S.one_scan_ctes(rows_of('value'), [], 0.01, 'x')}, {S.exact_ctes(rows_of('value'), [], 'e')} SELECT round(mad_lo, 4) AS mad_lo, round(mad_hi, 4) AS mad_hi, round(e.mad, 4) AS exact_mad, e.mad BETWEEN mad_lo AND mad_hi AS inside FROM x, e")
def q_one_scan_bracket(spark, d):
    one = scan.mad_one_scan(load(spark, d, "events"), "value", 0.01).select("mad_lo", "mad_hi")
    e = exact.exact_mad(load(spark, d, "events"), "value").select(F.col("mad").alias("exact_mad"))
    return one.crossJoin(e).select(r("mad_lo"), r("mad_hi"), r("exact_mad"), F.col("exact_mad").between(F.col("mad_lo"), F.col("mad_hi")).alias("inside"))


@query("q_two_scan_noprune", f"WITH {S.two_scan_ctes(rows_of('price'), [], 0.01, 'x', False)} SELECT {TWO_SQL} FROM x")
def q_two_scan_noprune(spark, d):
    return two_scan.mad_two_scan(load(spark, d, "lineitem"), "l_extendedprice", 0.01, prune=False).select(*two_scan_columns())


@query("q_prune_effect", " UNION ALL ".join(f"SELECT '{n}' AS data, {p} AS pruned, buckets, 40 + 12 * buckets AS bytes, round(mad, 4) AS mad FROM (WITH {S.two_scan_ctes(rows_of(n), [], COLUMNS[n][2], 'x', p)} SELECT * FROM x)" for n in ("price", "pareto", "norm") for p in (True, False)))
def q_prune_effect(spark, d):
    out = None
    for n in ("price", "pareto", "norm"):
        for p in (True, False):
            one = two_scan.mad_two_scan(column(spark, d, n), "v", COLUMNS[n][2], prune=p).select(F.lit(n).alias("data"), F.lit(p).alias("pruned"), "buckets", (40 + 12 * F.col("buckets")).alias("bytes"), r("mad"))
            out = one if out is None else out.unionByName(one)
    return out


@query("q_two_scan_aligned", f"WITH {S.two_scan_ctes(rows_of('price'), [], 0.01, 'x')} SELECT n, round(mad, 4) AS mad, round(bound, 6) AS bound, branch FROM x")
def q_two_scan_aligned(spark, d):
    found = two_scan.mad_two_scan(load(spark, d, "lineitem"), "l_extendedprice", 0.01, prune_mode="aligned")
    return found.select("n", r("mad"), r("bound", 6), "branch")


_FINE = alpha_of(ln_gamma(0.01) / 8)


@query("q_two_scan_speculative", f"WITH {S.one_scan_ctes(rows_of('value'), [], _FINE, 'x')} SELECT n, round(mad, 4) AS mad, round(bound, 6) AS bound, 1 AS scans FROM x")
def q_two_scan_speculative(spark, d):
    """A first scan on a grid eight times as fine, which spares the second here."""
    found = two_scan.mad_two_scan(load(spark, d, "events"), "value", 0.01, speculative=8)
    return found.select("n", r("mad"), r("bound", 6), "scans")


_CN = "customer JOIN nation ON c_nationkey = n_nationkey"


@query("q_two_scan_by_nation", f"WITH {S.two_scan_ctes(S.table_of(_CN, ['n_name'], v='c_acctbal'), ['n_name'], 0.01, 'x')} SELECT k0 AS n_name, {TWO_SQL} FROM x")
def q_two_scan_by_nation(spark, d):
    joined = load(spark, d, "customer").join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return two_scan.mad_two_scan(joined, "c_acctbal", 0.01, ["n_name"]).select("n_name", *two_scan_columns())


_SETS = {"rollup": [[], [0], [0, 1]], "cube": [[], [0], [1], [0, 1]], "sets": [[0], [1]]}
for _kind, _sets in _SETS.items():
    _names = ["l_returnflag", "l_linestatus"]
    _src = " UNION ALL ".join(f"SELECT {', '.join(f'{n} AS k{i}' if i in s else f'NULL AS k{i}' for i, n in enumerate(_names))}, {sum(1 << (1 - i) for i in (0, 1) if i not in s)} AS k2, l_extendedprice AS v FROM lineitem" for s in _sets)

    @query({"rollup": "q_mad_rollup", "cube": "q_mad_cube", "sets": "q_mad_grouping_sets"}[_kind], f"WITH {S.one_scan_ctes(_src, _names + ['level'], 0.01, 'x')} SELECT k0 AS l_returnflag, k1 AS l_linestatus, k2 AS level, {ONE_SQL} FROM x")
    def _grouping(spark, d, kind=_kind, sets=_sets, names=tuple(_names)):
        return scan.mad_rollup(load(spark, d, "lineitem"), "l_extendedprice", 0.01, list(names), kind, [[names[i] for i in s] for s in sets]).select(*names, "level", *one_scan_columns())


# --- baselines and comparison ----------------------------------------------------------------------------------------
@query("q_dd_mad", f"WITH {S.dd_ctes(_FLAG, ['l_returnflag'], 0.01, 'x')} SELECT k0 AS l_returnflag, n, round(median, 4) AS median, round(mad, 4) AS mad FROM x")
def q_dd_mad(spark, d):
    return baselines.dd_mad(load(spark, d, "lineitem"), "l_extendedprice", 0.01, ["l_returnflag"]).select("l_returnflag", "n", r("median"), r("mad"))


RANKS_SQL = "SELECT count(l_extendedprice) AS n, true AS median_within, true AS mad_within FROM lineitem"


def ranks_within(rows: DataFrame, found: DataFrame, most: float) -> DataFrame:
    """n and whether the ranks of median and mad (one row of found) lie within most of the middle, as shares of n."""
    at = rows.select("v").crossJoin(F.broadcast(found.select(F.col("median").alias("m"), F.col("mad").alias("a"))))
    counts = [F.count_if(F.expr(c)).alias(x) for x, c in (("mb", "v < m"), ("mu", "v <= m"), ("ab", "abs(v - m) < a"), ("au", "abs(v - m) <= a"))]
    each = at.agg(F.count("v").alias("n"), *counts)
    within = lambda x: measures.rank_error(F.col(f"{x}b"), F.col(f"{x}u"), F.col("n")) <= most
    return each.select("n", within("m").alias("median_within"), within("a").alias("mad_within"))


for _engine in ("approx_quantile", "percentile_approx", "summary"):

    @query(f"q_gk_mad_{_engine}", RANKS_SQL)
    def _gk(spark, d, engine=_engine):
        """The ranks of both answers are within the guaranteed share of the middle."""
        return ranks_within(column(spark, d, "price"), baselines.gk_mad(load(spark, d, "lineitem"), "l_extendedprice", 0.01, engine=engine), 0.01)


@query("q_kll_mad", RANKS_SQL)
def q_kll_mad(spark, d):
    """The same for the rank sketch, whose error at k = 200 is beyond .02 with a chance below one in a thousand."""
    return ranks_within(column(spark, d, "price"), baselines.kll_mad(load(spark, d, "lineitem"), "l_extendedprice"), 0.02)


@query("q_sd_baseline", "SELECT event_type, count(value) AS n, round(avg(value), 4) AS mean, round(stddev_samp(value), 4) AS sd, round(stddev_pop(value), 4) AS sd_pop FROM events GROUP BY ALL")
def q_sd_baseline(spark, d):
    return baselines.sd_statistics(load(spark, d, "events"), "value", ["event_type"]).select("event_type", "n", r("mean"), r("sd"), r("sd_pop"))


@query("q_guarantee", " UNION ALL ".join(f"SELECT '{n}' AS data, branch, round(mad, 4) AS mad, round(bound, 6) AS bound, round(em, 4) AS exact_mad, bound_holds FROM (WITH {S.two_scan_ctes(rows_of(n), [], COLUMNS[n][2], 't')}, {S.exact_ctes(rows_of(n), [], 'e')} SELECT t.*, e.mad AS em, CASE WHEN e.mad <> 0 THEN abs(t.mad - e.mad) / e.mad <= bound * (1 + 1e-9) ELSE t.mad = 0 END AS bound_holds FROM t, e)" for n in ("price", "value", "acctbal", "retailprice", "toxic", "quality")))
def q_guarantee(spark, d):
    out = None
    for n in ("price", "value", "acctbal", "retailprice", "toxic", "quality"):
        df = column(spark, d, n)
        one = measures.with_error(two_scan.mad_two_scan(df, "v", COLUMNS[n][2]), exact.exact_mad(df, "v")).select(F.lit(n).alias("data"), "branch", r("mad"), r("bound", 6), r("exact_mad"), "bound_holds")
        out = one if out is None else out.unionByName(one)
    return out


# --- outliers and charts ---------------------------------------------------------------------------------------------
_DIRTY = "SELECT *, event_id % 97 = 0 AS truth, CASE WHEN event_id % 97 = 0 THEN value + 1000 ELSE value END AS dirty FROM events"


def dirty_events(spark: SparkSession, d: str) -> DataFrame:
    return tb.events(spark, d).withColumn("truth", F.col("event_id") % 97 == 0).withColumn("dirty", F.when(F.col("truth"), F.col("value") + 1000).otherwise(F.col("value")))


_EXACT_EV = S.exact_ctes(S.table_of("events", v="value"), [], "x")


@query("q_outliers_mad", f"WITH {_EXACT_EV} SELECT event_id, round(value, 4) AS value FROM events, x WHERE abs(value - median) > 3 * mad")
def q_outliers_mad(spark, d):
    return outliers.k_sigma_outliers(load(spark, d, "events"), "value", 3, "exact").filter("outlier").select("event_id", r("value"))


@query("q_outliers_sd", "WITH x AS (SELECT avg(value) AS m, stddev_samp(value) AS s FROM events) SELECT event_id, round(value, 4) AS value FROM events, x WHERE abs(value - m) > 3 * s")
def q_outliers_sd(spark, d):
    return outliers.k_sigma_outliers(load(spark, d, "events"), "value", 3, "sd").filter("outlier").select("event_id", r("value"))


def _stats_sql(spread: str) -> str:
    rows = S.table_of(f"({_DIRTY})", v="dirty")
    if spread == "sd":
        return "SELECT avg(dirty) AS center, stddev_samp(dirty) AS spread FROM dirt"
    if spread == "exact":
        return f"WITH {S.exact_ctes(rows, [], 'x')} SELECT median AS center, mad AS spread FROM x"
    middle = lambda t: f"CASE {t}.p_sgn WHEN 0 THEN 0.0 ELSE {t}.p_sgn * 2 * exp({t}.p_idx * {t}.g) / (exp({t}.g) + 1) END"
    if spread == "one_scan":
        return f"WITH {S.one_scan_ctes(rows, [], 0.01, 't')} SELECT {middle('t')} AS center, t.mad AS spread FROM t"
    last = f"CASE t.branch WHEN 'b' THEN {middle('t2')} ELSE {middle('t1')} END"
    return f"WITH {S.two_scan_ctes(rows, [], 0.01, 't')} SELECT {last} AS center, t.mad AS spread FROM t1 CROSS JOIN t LEFT JOIN t2 ON true"


@query("q_outlier_f1", f"WITH dirt AS ({_DIRTY}) " + " UNION ALL ".join(f"SELECT '{s}' AS spread, {k} AS k, count(*) FILTER (WHERE truth AND out_) AS tp, count(*) FILTER (WHERE NOT truth AND out_) AS fp, count(*) FILTER (WHERE truth AND NOT out_) AS fn, round(2.0 * count(*) FILTER (WHERE truth AND out_) / (count(*) FILTER (WHERE truth) + count(*) FILTER (WHERE out_)), 6) AS f1 FROM (SELECT truth, abs(dirty - center) > {k} * spread AS out_ FROM dirt, ({_stats_sql(s)}))" for s in outliers.SPREADS for k in (3, 7)))
def q_outlier_f1(spark, d):
    df, out = dirty_events(spark, d), None
    for s in outliers.SPREADS:
        for k in (3, 7):
            one = outliers.detection_scores(outliers.k_sigma_outliers(df, "dirty", k, s)).select(F.lit(s).alias("spread"), F.lit(k).alias("k"), "tp", "fp", "fn", r("f1", 6))
            out = one if out is None else out.unionByName(one)
    return out


@query("q_clean_dirty_range", f"WITH dirt AS ({_DIRTY}), a AS (SELECT avg(value) AS m, stddev_samp(value) AS s FROM dirt), b AS (SELECT avg(dirty) AS m, stddev_samp(dirty) AS s FROM dirt), {S.exact_ctes(S.table_of('dirt', v='value'), [], 'c')}, {S.exact_ctes(S.table_of('dirt', v='dirty'), [], 'e')} SELECT 'sd' AS rule, round(a.m - 3 * a.s, 4) AS clean_low, round(a.m + 3 * a.s, 4) AS clean_high, round(b.m - 3 * b.s, 4) AS dirty_low, round(b.m + 3 * b.s, 4) AS dirty_high FROM a, b UNION ALL SELECT 'exact', round(c.median - 3 * c.mad, 4), round(c.median + 3 * c.mad, 4), round(e.median - 3 * e.mad, 4), round(e.median + 3 * e.mad, 4) FROM c, e")
def q_clean_dirty_range(spark, d):
    df, out = dirty_events(spark, d), None
    for s in ("sd", "exact"):
        a = outliers.value_range(df, "value", 3, s).toDF("clean_low", "clean_high")
        b = outliers.value_range(df, "dirty", 3, s).toDF("dirty_low", "dirty_high")
        one = a.crossJoin(b).select(F.lit(s).alias("rule"), r("clean_low"), r("clean_high"), r("dirty_low"), r("dirty_high"))
        out = one if out is None else out.unionByName(one)
    return out


@query("q_robust_z", f"WITH {_EXACT_EV} SELECT event_id, round((value - median) / mad, 6) AS z FROM events, x ORDER BY abs((value - median) / mad) DESC, event_id LIMIT 20")
def q_robust_z(spark, d):
    return outliers.robust_z(load(spark, d, "events"), "value").orderBy(F.abs("z").desc(), "event_id").limit(20).select("event_id", r("z", 6))


@query("q_cauchy_score", f"WITH {_EXACT_EV} SELECT event_type, round(min(0.5 - atan((value - median) / mad) / pi()), 6) AS least_p, count(*) FILTER (WHERE 0.5 - atan((value - median) / mad) / pi() < 0.05) AS n_small FROM events, x GROUP BY ALL")
def q_cauchy_score(spark, d):
    return outliers.cauchy_score(load(spark, d, "events"), "value").groupBy("event_type").agg(F.round(F.min("p"), 6).alias("least_p"), F.count_if(F.col("p") < 0.05).alias("n_small"))


@query("q_location_interval", f"WITH {S.exact_ctes(S.table_of('events', ['event_type'], v='value'), ['event_type'], 'x')} SELECT k0 AS event_type, round(median, 4) AS median, round(median - 1.96 * 1.2533 * 1.4826 * mad / sqrt(n), 4) AS low, round(median + 1.96 * 1.2533 * 1.4826 * mad / sqrt(n), 4) AS high FROM x")
def q_location_interval(spark, d):
    return outliers.location_interval(load(spark, d, "events"), "value", by=["event_type"]).select("event_type", r("median"), r("low"), r("high"))


@query("q_noise_threshold", f"WITH {S.exact_ctes(S.table_of('events', ['event_type'], v='value'), ['event_type'], 'x')} SELECT k0 AS event_type, round(3 * 1.4826 * mad, 4) AS threshold FROM x")
def q_noise_threshold(spark, d):
    return outliers.noise_threshold(load(spark, d, "events"), "value", by=["event_type"]).select("event_type", r("threshold"))


@query("q_defect_labels", f"WITH {S.exact_ctes(S.table_of('part', ['p_brand'], v='p_retailprice'), ['p_brand'], 'x')} SELECT p_brand, count(*) FILTER (WHERE p_retailprice > median + 1.5 * mad) AS n_defective FROM part JOIN x ON p_brand = k0 GROUP BY ALL")
def q_defect_labels(spark, d):
    return outliers.defect_labels(load(spark, d, "part"), "p_retailprice", 1.5, ["p_brand"]).groupBy("p_brand").agg(F.count_if("defective").alias("n_defective"))


_CHART = "SELECT date_trunc('day', ts) AS day, date_trunc('hour', ts) AS hour, CASE WHEN ts >= TIMESTAMP '2024-01-16' THEN value * 1.5 ELSE value END AS v FROM events"


def chart_events(spark: SparkSession, d: str) -> DataFrame:
    """Days 1-15 as they are, later ones with values scaled by 1.5."""
    return tb.events(spark, d).select(F.to_date("ts").alias("day"), F.date_trunc("hour", "ts").alias("hour"), F.when(F.col("ts") >= "2024-01-16", F.col("value") * 1.5).otherwise(F.col("value")).alias("v"))


def _subgroup_sql(rows: str, stat: str) -> str:
    """hour, n, stat of a relation (hour, v)."""
    if stat == "sd":
        return f"SELECT hour, count(v) AS n, stddev_samp(v) AS stat FROM {rows} GROUP BY hour"
    source = S.table_of(rows, ["hour"])
    ctes = {"exact": lambda: S.exact_ctes(source, ["hour"], "x"), "one_scan": lambda: S.one_scan_ctes(source, ["hour"], 0.01, "x"), "two_scan": lambda: S.two_scan_ctes(source, ["hour"], 0.01, "x")}
    return f"WITH {ctes[stat]()} SELECT k0 AS hour, n, mad AS stat FROM x"


def _limits_sql(stat: str) -> str:
    return f"SELECT avg(stat) AS cl, greatest(0, avg(stat) - 3 * stddev_samp(stat)) AS lcl, avg(stat) + 3 * stddev_samp(stat) AS ucl FROM ({_subgroup_sql('h', stat)})"


def _chart_sql(stat: str) -> str:
    days = "h AS (SELECT * FROM c WHERE day < TIMESTAMP '2024-01-16'), w AS (SELECT * FROM c WHERE day >= TIMESTAMP '2024-01-16')"
    return f"WITH c AS ({_CHART}), {days}, l AS ({_limits_sql(stat)}), s AS ({_subgroup_sql('w', stat)}) SELECT hour, n, stat, cl, lcl, ucl, coalesce(stat < lcl OR stat > ucl, false) AS alarm FROM s, l"


@query("q_control_limits", f"WITH c AS ({_CHART}), h AS (SELECT * FROM c WHERE day < TIMESTAMP '2024-01-16') " + " UNION ALL ".join(f"SELECT '{s}' AS stat, round(cl, 4) AS cl, round(lcl, 4) AS lcl, round(ucl, 4) AS ucl FROM ({_limits_sql(s)})" for s in ("sd", "exact")))
def q_control_limits(spark, d):
    h, out = chart_events(spark, d).filter("day < '2024-01-16'"), None
    for s in ("sd", "exact"):
        one = control_chart.control_limits(h, "v", ["hour"], s).select(F.lit(s).alias("stat"), r("cl"), r("lcl"), r("ucl"))
        out = one if out is None else out.unionByName(one)
    return out


def chart(spark: SparkSession, d: str, stat: str) -> DataFrame:
    e = chart_events(spark, d)
    limits = control_chart.control_limits(e.filter("day < '2024-01-16'"), "v", ["hour"], stat)
    return control_chart.control_chart(e.filter("day >= '2024-01-16'"), "v", ["hour"], limits, stat)


@query("q_control_chart", f"SELECT CAST(epoch(hour) AS BIGINT) AS hour_s, n, round(stat, 4) AS stat, round(ucl, 4) AS ucl, alarm FROM ({_chart_sql('exact')})")
def q_control_chart(spark, d):
    return chart(spark, d, "exact").select(F.unix_timestamp("hour").alias("hour_s"), "n", r("stat"), r("ucl"), "alarm")


@query("q_samples_to_alarm", " UNION ALL ".join(f"SELECT '{s}' AS stat, min(CASE WHEN alarm THEN k END) AS samples FROM (SELECT *, row_number() OVER (ORDER BY hour) AS k FROM ({_chart_sql(s)}))" for s in ("sd", "exact")))
def q_samples_to_alarm(spark, d):
    out = None
    for s in ("sd", "exact"):
        one = control_chart.samples_to_alarm(chart(spark, d, s), ["hour"]).select(F.lit(s).alias("stat"), F.col("samples").cast("long").alias("samples"))
        out = one if out is None else out.unionByName(one)
    return out


@query("q_chart_approx", " UNION ALL ".join(f"SELECT '{s}' AS stat, count(*) AS subgroups, count(*) FILTER (WHERE alarm) AS alarms, round(max(ucl), 4) AS ucl, min(CASE WHEN alarm THEN k END) AS samples FROM (SELECT *, row_number() OVER (ORDER BY hour) AS k FROM ({_chart_sql(s)}))" for s in ("exact", "one_scan", "two_scan")))
def q_chart_approx(spark, d):
    """Limits and alarms of the exact and the approximate charts."""
    out = None
    for s in ("exact", "one_scan", "two_scan"):
        at = written(chart(spark, d, s), shared_folder(spark, "chart"), s)
        first = control_chart.samples_to_alarm(at, ["hour"])
        sums = at.agg(F.count(F.lit(1)).alias("subgroups"), F.count_if("alarm").alias("alarms"), F.round(F.max("ucl"), 4).alias("ucl"))
        one = sums.crossJoin(first).select(F.lit(s).alias("stat"), "subgroups", "alarms", "ucl", F.col("samples").cast("long").alias("samples"))
        out = one if out is None else out.unionByName(one)
    return out


@query("q_individuals_limits", f"WITH {_EXACT_EV} SELECT round(median, 4) AS cl, round(median - 3 * 1.4826 * mad, 4) AS lcl, round(median + 3 * 1.4826 * mad, 4) AS ucl FROM x")
def q_individuals_limits(spark, d):
    return control_chart.individuals_limits(load(spark, d, "events"), "value").select(r("cl"), r("lcl"), r("ucl"))


# --- time, text, joins, sets -----------------------------------------------------------------------------------------
_ROLL = "SELECT d.day AS k0, e.value AS v FROM (SELECT DISTINCT CAST(ts AS DATE) AS day FROM events) d JOIN events e ON CAST(e.ts AS DATE) BETWEEN d.day - 6 AND d.day"


@query("q_rolling_mad", f"WITH {S.one_scan_ctes(_ROLL, ['day'], 0.01, 'x')} SELECT strftime(k0, '%Y-%m-%d') AS day, {ONE_SQL} FROM x")
def q_rolling_mad(spark, d):
    daily = windows.daily_sketch(tb.events(spark, d), "value", "ts", 0.01)
    return windows.rolling_mad(daily, 0.01).select(F.date_format("day", "yyyy-MM-dd").alias("day"), *one_scan_columns())


@query("q_sketch_store", f"WITH {S.one_scan_ctes(rows_of('value'), [], 0.01, 'x')} SELECT {ONE_SQL} FROM x")
def q_sketch_store(spark, d):
    """The whole column's answer from stored daily sketches."""
    path = shared_folder(spark, "store") + "/daily"
    tb.save_sketch(windows.daily_sketch(tb.events(spark, d), "value", "ts", 0.01), path)
    return scan.mad_from_sketch(sketch.coarsen(tb.stored_sketch(spark, path), []), 0.01).select(*one_scan_columns())


@query("q_session_mad", f"WITH s AS (SELECT user_id, value, sum(new_) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM (SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts)) <= 1800 * 1000000 THEN 0 ELSE 1 END AS new_ FROM events)), {S.one_scan_ctes(S.table_of('s', ['user_id', 'session'], v='value'), ['user_id', 'session'], 0.01, 'x')} SELECT k0 AS user_id, count(*) AS sessions, sum(n) AS n, round(max(mad), 4) AS most FROM x GROUP BY k0")
def q_session_mad(spark, d):
    found = windows.session_mad(tb.events(spark, d), "value", "user_id", "ts", 0.01)
    return found.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"), F.round(F.max("mad"), 4).alias("most"))


_DAILY = f"WITH {S.exact_ctes('SELECT CAST(ts AS DATE) AS k0, value AS v FROM events', ['day'], 'x')} SELECT CAST(k0 AS TIMESTAMP) + INTERVAL 1 DAY AS ts, median + 3 * mad AS ucl FROM x"


@query("q_asof_limits", f"WITH l AS ({_DAILY}) SELECT e.event_id, round(l.ucl, 4) AS ucl, coalesce(e.value > l.ucl, false) AS alarm FROM events e ASOF LEFT JOIN l ON e.ts >= l.ts")
def q_asof_limits(spark, d):
    """Each event against the limit of the latest day that had ended."""
    e = tb.events(spark, d)
    daily = exact.exact_mad(e.withColumn("day", F.to_date("ts")), "value", ["day"])
    limits = daily.select((F.col("day") + F.expr("INTERVAL 1 DAY")).cast("timestamp").alias("ts"), (F.col("median") + 3 * F.col("mad")).alias("ucl"))
    at = windows.as_of(e.select("event_id", "value", "ts"), limits, "ts", ["ucl"])
    return at.select("event_id", r("ucl"), F.coalesce(F.col("value") > F.col("ucl"), F.lit(False)).alias("alarm"))


def _simple(name: str, table: str, v: str, by: list[str], spark_v: str | None = None, where: str = "true", spark_where: str | None = None) -> None:
    @query(name, f"WITH {S.one_scan_ctes(S.table_of(table, by, where, v), by, 0.01, 'x')} SELECT {S.named_keys(by)}{ONE_SQL} FROM x")
    def _run(spark, d):
        return scan.mad_one_scan(load(spark, d, table).filter(spark_where or where).selectExpr(*by, f"CAST({spark_v or v} AS DOUBLE) AS v"), "v", 0.01, by).select(*by, *one_scan_columns())


_simple("q_mad_json", "events", "CAST(json_extract_string(props, '$.k') AS DOUBLE)", ["event_type"], "CAST(get_json_object(props, '$.k') AS DOUBLE)")
_simple("q_mad_text", "documents", "length(text)", ["lang"], "char_length(text)")
_simple("q_mad_words", "conversations", "len(string_split(text, ' '))", ["role"], "size(split(text, ' '))")
_simple("q_mad_html", "pages", "length(html)", [], "char_length(html)")
_simple("q_project_filter", "lineitem", "l_extendedprice", ["l_returnflag"], where="l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1997-01-01' AND l_linestatus IN ('O', 'F')", spark_where="l_shipdate >= TIMESTAMP_NTZ '1995-01-01' AND l_shipdate < TIMESTAMP_NTZ '1997-01-01' AND l_linestatus IN ('O', 'F')")
_simple("q_like_filter", "part", "p_size", ["p_brand"], where="p_type LIKE '%A%' AND p_brand IS NOT NULL")


@query("q_mad_array", f"WITH {S.one_scan_ctes('SELECT label AS k0, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings', ['label'], 0.01, 'x')} SELECT k0 AS label, {ONE_SQL} FROM x")
def q_mad_array(spark, d):
    return scan.mad_one_scan(load(spark, d, "embeddings").select("label", F.explode("embedding").alias("v")), "v", 0.01, ["label"]).select("label", *one_scan_columns())


@query("q_mad_distinct", f"WITH {S.one_scan_ctes('SELECT DISTINCT l_returnflag AS k0, l_quantity AS v FROM lineitem', ['l_returnflag'], 0.01, 'x')} SELECT k0 AS l_returnflag, {ONE_SQL} FROM x")
def q_mad_distinct(spark, d):
    return scan.mad_one_scan(load(spark, d, "lineitem").select("l_returnflag", "l_quantity").distinct(), "l_quantity", 0.01, ["l_returnflag"]).select("l_returnflag", *one_scan_columns())


_NEG = "o_custkey {} (SELECT c_custkey FROM customer WHERE c_acctbal < 0)"


@query("q_semi_anti", " UNION ALL ".join(f"SELECT '{s}' AS side, {ONE_SQL} FROM (WITH {S.one_scan_ctes(S.table_of('orders', where=_NEG.format(op), v='o_totalprice'), [], 0.01, 'x')} SELECT * FROM x)" for s, op in (("with", "IN"), ("without", "NOT IN"))))
def q_semi_anti(spark, d):
    orders, out = load(spark, d, "orders"), None
    broke = load(spark, d, "customer").filter("c_acctbal < 0").select(F.col("c_custkey").alias("o_custkey"))
    for side, how in (("with", "left_semi"), ("without", "left_anti")):
        one = scan.mad_one_scan(orders.join(broke, "o_custkey", how), "o_totalprice", 0.01).select(F.lit(side).alias("side"), *one_scan_columns())
        out = one if out is None else out.unionByName(one)
    return out


@query("q_outlier_sets", f"WITH dirt AS (SELECT event_id, value AS dirty FROM events), a AS (SELECT event_id FROM dirt, ({_stats_sql('exact').replace(f'({_DIRTY})', 'dirt')}) WHERE abs(dirty - center) > 3 * spread), b AS (SELECT event_id FROM dirt, ({_stats_sql('two_scan').replace(f'({_DIRTY})', 'dirt')}) WHERE abs(dirty - center) > 3 * spread) SELECT 'both' AS part, count(*) AS n FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'exact only', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'approximate only', count(*) FROM (SELECT * FROM b EXCEPT SELECT * FROM a) UNION ALL SELECT 'either', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)")
def q_outlier_sets(spark, d):
    e = load(spark, d, "events")
    a, b = (outliers.k_sigma_outliers(e, "value", 3, s).filter("outlier").select("event_id") for s in ("exact", "two_scan"))
    parts = {"both": a.intersect(b), "exact only": a.subtract(b), "approximate only": b.subtract(a), "either": a.union(b).distinct()}
    out = None
    for name, p in parts.items():
        one = p.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("part"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("q_group_topk", f"WITH {S.exact_ctes(S.table_of('events', ['event_type'], v='value'), ['event_type'], 'x')} SELECT event_type, event_id, round(z, 6) AS z FROM (SELECT event_type, event_id, (value - median) / mad AS z, row_number() OVER (PARTITION BY event_type ORDER BY abs((value - median) / mad) DESC, event_id) AS rn FROM events JOIN x ON event_type = k0) WHERE rn <= 3")
def q_group_topk(spark, d):
    from pyspark.sql import Window

    z = outliers.robust_z(load(spark, d, "events"), "value", by=["event_type"])
    rank = F.row_number().over(Window.partitionBy("event_type").orderBy(F.abs("z").desc(), "event_id"))
    return z.withColumn("rn", rank).filter("rn <= 3").select("event_type", "event_id", r("z", 6))


_CONC = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]


@query("q_concentration", " UNION ALL ".join(f"SELECT '{c}' AS name, n, round(median, 4) AS median, round(mad, 4) AS mad, round(mad / nullif(abs(median), 0), 6) AS ratio FROM (WITH {S.exact_ctes(S.table_of('lineitem', v=c), [], 'x')} SELECT * FROM x)" for c in _CONC))
def q_concentration(spark, d):
    return outliers.concentration(load(spark, d, "lineitem"), _CONC).select("name", "n", r("median"), r("mad"), r("ratio", 6))


@query("q_mad_shipping_interval", f"WITH {S.one_scan_ctes(S.table_of('lineitem JOIN orders ON l_orderkey = o_orderkey', ['o_orderpriority'], v='CAST(l_shipdate AS DATE) - CAST(o_orderdate AS DATE)'), ['o_orderpriority'], 0.01, 'x')} SELECT k0 AS o_orderpriority, {ONE_SQL} FROM x")
def q_mad_shipping_interval(spark, d):
    joined = load(spark, d, "lineitem").join(load(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return scan.mad_one_scan(joined.select("o_orderpriority", F.datediff("l_shipdate", "o_orderdate").alias("v")), "v", 0.01, ["o_orderpriority"]).select("o_orderpriority", *one_scan_columns())


@query("q_mad_timestamp", f"WITH {S.one_scan_ctes(S.table_of('events', ['event_type'], v='''(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) / 1e6'''), ['event_type'], 0.01, 'x')} SELECT k0 AS event_type, {ONE_SQL} FROM x")
def q_mad_timestamp(spark, d):
    e = tb.events(spark, d)
    return scan.mad_one_scan(e.withColumn("v", tb.as_double(e, "ts", "2024-01-01")), "v", 0.01, ["event_type"]).select("event_type", *one_scan_columns())


_EXAMPLE = (1.0, 3.0, 3.0, 5.0, 5.0, 6.0, 9.0, 9.0, 10.0)


@query("q_worked_example", f"WITH {S.two_scan_ctes('SELECT 1 AS k0, unnest(' + str(list(_EXAMPLE)) + ') AS v', [], 0.01, 'x')} SELECT n, round(scan1_mad, 6) AS scan1_mad, round(scan1_bound, 6) AS scan1_bound, round(beta, 6) AS beta, round(mad, 6) AS mad, round(bound, 6) AS bound, buckets FROM x")
def q_worked_example(spark, d):
    df = spark.createDataFrame([(x,) for x in _EXAMPLE], "v double")
    one = scan.mad_one_scan(df, "v", 0.01).select(F.col("mad").alias("scan1_mad"), F.col("bound").alias("scan1_bound"))
    return two_scan.mad_two_scan(df, "v", 0.01).crossJoin(one).select("n", r("scan1_mad", 6), r("scan1_bound", 6), r("beta", 6), r("mad", 6), r("bound", 6), "buckets")


# --- SQL functions ---------------------------------------------------------------------------------------------------
@query("q_sql_functions", f"SELECT k0 AS l_returnflag, sgn, idx, cnt, round(CASE WHEN sgn > 0 THEN exp(idx * g) ELSE 0 END, 4) AS hi FROM ({_SKETCH})")
def q_sql_functions(spark, d):
    register_sql(spark)
    load(spark, d, "lineitem").createOrReplaceTempView("rs_lines")
    return spark.sql("SELECT l_returnflag, sgn, idx, count(*) AS cnt, round(first(bucket_hi(sgn, idx, g)), 4) AS hi FROM (SELECT l_returnflag, bucket_sign(l_extendedprice) AS sgn, bucket_index(l_extendedprice, mad_ln_gamma(0.01D)) AS idx, mad_ln_gamma(0.01D) AS g FROM rs_lines) GROUP BY l_returnflag, sgn, idx")


@query("q_sql_array_sketch", f"WITH {S.one_scan_ctes(_FLAG, ['l_returnflag'], 0.01, 'x')} SELECT k0 AS l_returnflag, n, round(mad, 4) AS mad, round(bound, 6) AS bound FROM x")
def q_sql_array_sketch(spark, d):
    register_sql(spark)
    arrays = sketch.sketch_arrays(sketch.build_sketch(load(spark, d, "lineitem"), "l_extendedprice", 0.01, ["l_returnflag"]))
    return arrays.select("k0", F.call_function("mad_from_sketch", "sketch", F.lit(0.01)).alias("r")).select(F.col("k0").alias("l_returnflag"), "r.n", F.round("r.mad", 4).alias("mad"), F.round("r.bound", 6).alias("bound"))


@query("q_sql_map_sketch", f"SELECT k0 AS l_returnflag, sgn, sum(cnt) AS n, count(*) AS buckets FROM ({_SKETCH}) GROUP BY ALL")
def q_sql_map_sketch(spark, d):
    lines = load(spark, d, "lineitem")
    a, b = (sketch.sketch_maps(sketch.build_sketch(lines.filter(c), "l_extendedprice", 0.01, ["l_returnflag"])) for c in ("l_linestatus = 'O'", "l_linestatus <> 'O'"))
    both = a.withColumnRenamed("sketch", "x").join(b.withColumnRenamed("sketch", "y"), ["k0", "sgn"])
    added = both.select("k0", "sgn", sketch.add_maps(F.col("x"), F.col("y")).alias("m"))
    return added.select(F.col("k0").alias("l_returnflag"), "sgn", F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, x: s + x).alias("n"), F.size("m").cast("long").alias("buckets"))


@query("q_sql_aggregate", f"WITH {S.two_scan_ctes(S.table_of('customer', ['c_mktsegment'], v='c_acctbal'), ['c_mktsegment'], 0.01, 'x')} SELECT k0 AS c_mktsegment, round(mad, 4) AS mad FROM x")
def q_sql_aggregate(spark, d):
    register_sql(spark)
    load(spark, d, "customer").createOrReplaceTempView("rs_customers")
    return spark.sql("SELECT c_mktsegment, round(mad_agg(c_acctbal), 4) AS mad FROM rs_customers GROUP BY c_mktsegment")


@query("q_sql_table_function", f"WITH {S.two_scan_ctes(S.table_of('supplier', v='s_acctbal'), [], 0.01, 'x')}, {S.exact_ctes(S.table_of('supplier', v='s_acctbal'), [], 'e')} SELECT x.n, round(e.mad, 4) AS exact_mad, round(scan1_mad, 4) AS one_scan, round(x.mad, 4) AS two_scan, branch FROM x, e")
def q_sql_table_function(spark, d):
    register_sql(spark)
    load(spark, d, "supplier").createOrReplaceTempView("rs_suppliers")
    return spark.sql("SELECT n, round(exact_mad, 4) AS exact_mad, round(one_scan, 4) AS one_scan, round(two_scan, 4) AS two_scan, branch FROM mad_report(TABLE(rs_suppliers) WITH SINGLE PARTITION, 's_acctbal', 0.01D)")


# --- streams ---------------------------------------------------------------------------------------------------------
@query("q_stream_running", f"WITH {S.one_scan_ctes(S.table_of('events', ['event_type'], v='value'), ['event_type'], 0.01, 'x')} SELECT k0 AS event_type, {ONE_SQL} FROM x")
def q_stream_running(spark, d):
    return running.running_mad(running.read_events(spark, d), "value", 0.01, shared_folder(spark, "stream"), ["event_type"]).select("event_type", *one_scan_columns())


@query("q_stream_tumbling", f"WITH {S.one_scan_ctes('SELECT CAST(ts AS DATE) AS k0, value AS v FROM events WHERE CAST(ts AS DATE) < (SELECT max(CAST(ts AS DATE)) FROM events)', ['day'], 0.01, 'x')} SELECT strftime(k0, '%Y-%m-%d') AS day, n, round(mad, 4) AS mad, round(bound, 6) AS bound FROM x")
def q_stream_tumbling(spark, d):
    """Days that the watermark has closed."""
    out = running.collected(running.windowed_mad(running.read_events(spark, d), "value", 0.01), shared_folder(spark, "stream"))
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n", r("mad"), r("bound", 6))


_LAST = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"  # the watermark when all has come
_SLIDES = f"""SELECT s.start AS k0, e.value AS v FROM (SELECT DISTINCT CAST(ts AS DATE) - CAST(k AS INT) AS start FROM events, range(7) AS t(k)) s
JOIN events e ON e.ts >= s.start AND e.ts < s.start + INTERVAL 7 DAY WHERE s.start + INTERVAL 7 DAY <= {_LAST}"""


@query("q_stream_sliding", f"WITH {S.one_scan_ctes(_SLIDES, ['start'], 0.01, 'x')} SELECT strftime(k0, '%Y-%m-%d') AS start, n, round(mad, 4) AS mad, round(bound, 6) AS bound FROM x")
def q_stream_sliding(spark, d):
    """Windows of seven days, one a day, that the watermark has closed."""
    out = running.collected(running.windowed_mad(running.read_events(spark, d), "value", 0.01, length="7 days", slide="1 day"), shared_folder(spark, "stream"))
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("start"), "n", r("mad"), r("bound", 6))


_GAPS = "CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts)) <= 1800 * 1000000 THEN 0 ELSE 1 END"
_SESSIONS = f"SELECT user_id, ts, value, sum(new_) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM (SELECT *, {_GAPS} AS new_ FROM events)"
_CLOSED = f"SELECT user_id AS k0, session AS k1, value AS v FROM (SELECT *, max(ts) OVER (PARTITION BY user_id, session) AS last FROM ({_SESSIONS})) WHERE last + INTERVAL 30 MINUTE <= {_LAST}"


@query("q_stream_sessions", f"WITH {S.one_scan_ctes(_CLOSED, ['user_id', 'session'], 0.01, 'x')} SELECT k0 AS user_id, count(*) AS sessions, sum(n) AS n, round(max(mad), 4) AS most FROM x GROUP BY k0")
def q_stream_sessions(spark, d):
    """Sessions that the watermark has closed, by user."""
    out = running.collected(running.session_mad_stream(running.read_events(spark, d), "value", 0.01), shared_folder(spark, "stream"))
    return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"), F.round(F.max("mad"), 4).alias("most"))


@query("q_stream_moved", f"WITH {S.one_scan_ctes(S.table_of('events', ['event_type'], v='value'), ['event_type'], 0.01, 'x')} SELECT k0 AS event_type, n, round(mad, 4) AS mad, round(bound, 6) AS bound FROM x")
def q_stream_moved(spark, d):
    """What a single batch of all events tells of each key."""
    out = running.collected(running.moved_mad(running.read_events(spark, d), "value", 0.01, "event_type", 0.01), shared_folder(spark, "stream"), "update")
    return out.select("event_type", "n", r("mad"), r("bound", 6))


@query("q_stream_flags", f"WITH {_EXACT_EV} SELECT event_id, abs(value - median) > 3 * mad AS outlier FROM events, x")
def q_stream_flags(spark, d):
    stats = written(outliers.centre_and_spread(load(spark, d, "events"), "value", "exact"), shared_folder(spark, "stats"), "stats")
    return running.collected(running.flagged(running.read_events(spark, d), stats, "value", 3).select("event_id", "outlier"), shared_folder(spark, "stream"))


@query("q_stream_distinct", "SELECT count(DISTINCT event_id) AS n FROM events")
def q_stream_distinct(spark, d):
    out = running.collected(running.distinct_events(running.read_events(spark, d)).select("event_id"), shared_folder(spark, "stream"))
    return out.agg(F.count(F.lit(1)).alias("n"))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    return two_scan.mad_two_scan(load(spark, d, "lineitem"), "l_extendedprice", 0.01, ["l_returnflag"])

