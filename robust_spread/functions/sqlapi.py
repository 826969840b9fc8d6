"""The methods in SQL: inlined scalar functions, Arrow functions on whole sketches, and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernel

RESULT = T.StructType([T.StructField("n", T.LongType()), T.StructField("mad", T.DoubleType()), T.StructField("bound", T.DoubleType())])
SCALARS = (
    "mad_ln_gamma(alpha DOUBLE) RETURNS DOUBLE RETURN ln((1 + alpha) / (1 - alpha))",
    "bucket_sign(v DOUBLE) RETURNS INT RETURN CAST(signum(v) AS INT)",
    "bucket_index(v DOUBLE, ln_g DOUBLE) RETURNS BIGINT RETURN CASE WHEN v <> 0 THEN CAST(ceil(ln(abs(v)) / ln_g) AS BIGINT) ELSE 0 END",
    "bucket_lo(s INT, i BIGINT, ln_g DOUBLE) RETURNS DOUBLE RETURN CASE WHEN s > 0 THEN exp((i - 1) * ln_g) WHEN s < 0 THEN -exp(i * ln_g) ELSE 0D END",
    "bucket_hi(s INT, i BIGINT, ln_g DOUBLE) RETURNS DOUBLE RETURN CASE WHEN s > 0 THEN exp(i * ln_g) WHEN s < 0 THEN -exp((i - 1) * ln_g) ELSE 0D END",
    "mad_estimate(lo DOUBLE, hi DOUBLE) RETURNS DOUBLE RETURN CASE WHEN lo > 0 THEN 2 * lo * hi / (lo + hi) ELSE 0D END",
    "mad_error_bound(lo DOUBLE, hi DOUBLE, alpha DOUBLE) RETURNS DOUBLE RETURN CASE WHEN hi = 0 THEN alpha WHEN lo > 0 THEN (hi - lo) / (hi + lo) ELSE 1D END",
)


def finish_array(sketch, alpha: float) -> dict | None:
    """n, mad, bound of an array of (sgn, idx, cnt); None without buckets."""
    if sketch is None or not len(sketch):
        return None
    sgn, idx, cnt = zip(*[(s["sgn"], s["idx"], s["cnt"]) for s in sketch], strict=True)
    g = kernel.ln_gamma(alpha)
    p, q = kernel.locate(sgn, idx, cnt, g)
    mad, bound, _, _ = kernel.bracket(kernel.bounds(sgn[p], idx[p], g), kernel.bounds(sgn[q], idx[q], g), alpha)
    return {"n": int(sum(cnt)), "mad": mad, "bound": bound}


@F.pandas_udf(RESULT)
def mad_from_sketch(sketch: pd.Series, alpha: pd.Series) -> pd.DataFrame:
    """Finishes array-form sketches, a batch of them at a time."""
    rows = [finish_array(s, a) for s, a in zip(sketch, alpha, strict=True)]
    return pd.DataFrame([r or {"n": None, "mad": None, "bound": None} for r in rows], columns=["n", "mad", "bound"]).astype({"n": "Int64", "mad": "float64", "bound": "float64"})


@F.pandas_udf(RESULT)
def mad_from_values(values: pd.Series, alpha: pd.Series) -> pd.DataFrame:
    """The same from arrays of values, for sets that one row can hold, such as a session."""
    out = []
    for v, a in zip(values, alpha, strict=True):
        v = [] if v is None else [x for x in v if x is not None]
        r = kernel.one_scan(v, a) if v else (None, None)
        out.append((len(v), r[0], r[1]))
    return pd.DataFrame(out, columns=["n", "mad", "bound"]).astype({"n": "Int64", "mad": "float64", "bound": "float64"})


@F.pandas_udf(T.DoubleType())
def mad_agg(v: pd.Series) -> float:
    """Two-scan deviation within 0.01 as an aggregate for small groups: all rows of a group go to one task."""
    v = v.dropna()
    return kernel.two_scan(v.tolist(), 0.01)[0] if len(v) else None


class MadReport:
    """mad_report(TABLE(t) [PARTITION BY k], 'column', eps): n, exact median and mad, one-scan and two-scan results."""

    @staticmethod
    def analyze(table, column, eps):
        from pyspark.sql.udtf import AnalyzeResult

        return AnalyzeResult(schema=T.StructType([T.StructField(n, T.LongType() if n == "n" else T.StringType() if n == "branch" else T.DoubleType()) for n in ("n", "median", "exact_mad", "one_scan", "one_bound", "two_scan", "two_bound", "branch")]))

    def __init__(self):
        self.values, self.eps = [], 0.01

    def eval(self, row, column, eps):
        self.eps = float(eps)
        if row[column] is not None:
            self.values.append(float(row[column]))

    def terminate(self):
        if self.values:
            median, mad = kernel.exact(self.values)
            one, two = kernel.one_scan(self.values, self.eps), kernel.two_scan(self.values, self.eps)
            yield len(self.values), float(median), float(mad), one[0], one[1], two[0], two[1], two[2]


def register_sql(spark: SparkSession) -> None:
    """Makes all of them known to the session's SQL."""
    for f in SCALARS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {f}")
    spark.udf.register("mad_from_sketch", mad_from_sketch)
    spark.udf.register("mad_from_values", mad_from_values)
    spark.udf.register("mad_agg", mad_agg)
    spark.udtf.register("mad_report", F.udtf(MadReport))
