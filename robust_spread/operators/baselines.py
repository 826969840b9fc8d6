"""What the methods are compared with: rank-error summaries and quantile sketches applied twice, and standard deviation."""

from __future__ import annotations

import bisect
from collections.abc import Iterable, Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import shared_folder, written
from ..sources.tables import normalise
from .exact import _deviations
from .scan import named
from .sketch import bucket_counts, collapse, keys, sketch_quantiles
from ..functions.columns import ln_gamma_of


def _join(a: DataFrame, b: DataFrame, by: list[str]) -> DataFrame:
    if not by:
        return a.crossJoin(b)
    return a.alias("a").join(b.alias("b"), F.expr(" AND ".join(f"a.{k} <=> b.{k}" for k in by))).select("a.*", *[f"b.{c}" for c in b.columns if c not in by])


def dd_mad(df: DataFrame, col: str, alpha: float, by: Sequence[str] = (), max_buckets: int | None = None) -> DataFrame:
    """n, median, mad, buckets (of the larger sketch): the quantile sketch's median, then that of deviations from it, in two
    passes. The error of mad has no bound."""
    rows = normalise(df, col, by)

    def median(r: DataFrame, name: str) -> DataFrame:
        s = bucket_counts(r, ln_gamma_of(alpha))
        s = collapse(s, max_buckets) if max_buckets else s
        size = s.groupBy(*keys(r)).agg(F.sum("cnt").alias("n"), F.count(F.lit(1)).alias(f"{name}_buckets"))
        return _join(size, sketch_quantiles(s, [0.5], alpha).select(*keys(r), F.col("value").alias(name)), keys(r))

    medians = written(median(rows, "median"), shared_folder(df.sparkSession, "dd"), "medians")  # both passes need it
    mads = median(_deviations(rows, medians.drop("n", "median_buckets")), "mad").drop("n")
    both = _join(medians, mads, keys(rows)).withColumn("buckets", F.greatest("median_buckets", "mad_buckets"))
    return named(both.drop("median_buckets", "mad_buckets"), by)


def gk_mad(df: DataFrame, col: str, rank_eps: float, by: Sequence[str] = (), engine: str = "percentile_approx", count: bool = True) -> DataFrame:
    """n, median, mad by a rank-error summary applied twice; rank_eps bounds ranks, not mad.

    'approx_quantile' is for a whole column, 'percentile_approx' for groups too, 'summary' our own summary, whose bytes
    and entries it also returns. 'approx_quantile' does not tell n, which takes a pass of its own: without count it is null.
    """
    rows = normalise(df, col, by)
    spark = df.sparkSession
    if engine == "approx_quantile":
        if by:
            raise ValueError("approx_quantile has no groups")
        n = rows.count() if count else None
        found = rows.approxQuantile("v", [0.5], rank_eps)
        if not found:
            return spark.createDataFrame([], "n long, median double, mad double")
        m = found[0]
        d = rows.select(F.abs(F.col("v") - F.lit(m)).alias("v")).approxQuantile("v", [0.5], rank_eps)[0]
        return spark.createDataFrame([(n, m, d)], "n long, median double, mad double")
    if engine == "summary":
        if by:
            raise ValueError("the summary engine has no groups")
        n, m, size1 = gk_quantile(rows, 0.5, rank_eps)
        if not n:
            return spark.createDataFrame([], "n long, median double, mad double, entries long, bytes long")
        _, d, size2 = gk_quantile(rows.select(F.abs(F.col("v") - F.lit(m)).alias("v")), 0.5, rank_eps)
        return spark.createDataFrame([(n, m, d, max(size1, size2), 20 * max(size1, size2))], "n long, median double, mad double, entries long, bytes long")
    accuracy = max(1, round(1 / rank_eps))
    of = lambda r, name: r.groupBy(*keys(r)).agg(F.count("v").alias("n"), F.percentile_approx("v", 0.5, accuracy).alias(name)).filter("n > 0")
    medians = of(rows, "median")
    mads = of(_deviations(rows, medians.drop("n")), "mad").drop("n")
    return named(_join(medians, mads, keys(rows)), by)


class RankSummary:
    """Entries (value, g, delta): an entry's least rank is the sum of g up to it, its greatest that plus delta."""

    def __init__(self, eps: float):
        self.eps, self.n, self.entries = eps, 0, []

    def add_sorted(self, values: list[float]) -> None:
        """Joins a sorted run; each run is an exact summary of itself."""
        self.merge([(v, 1, 0) for v in values], len(values))

    def merge(self, other: list[tuple[float, int, int]], n: int) -> None:
        """Entries of two summaries in value order; an entry gains the uncertainty of the other's next larger one."""
        a, b, out = self.entries, other, []
        va, vb = [x[0] for x in a], [x[0] for x in b]
        for own, rest, keys_ in ((a, b, vb), (b, a, va)):
            for v, g, d in own:
                k = bisect.bisect_right(keys_, v) if own is a else bisect.bisect_left(keys_, v)
                out.append((v, g, d + (rest[k][1] + rest[k][2] - 1 if k < len(rest) else 0)))
        self.entries, self.n = sorted(out), self.n + n
        self._compress()

    def _compress(self) -> None:
        most, out = 2 * self.eps * self.n, []
        for v, g, d in reversed(self.entries):
            if out and len(out) > 0 and g + out[-1][1] + out[-1][2] < most and len(out) > 1:
                w, h, e = out[-1]
                out[-1] = (w, g + h, e)
            else:
                out.append((v, g, d))
        self.entries = out[::-1]

    def query(self, share: float) -> float | None:
        need, low, best = max(1, -(-self.n * share // 1)), 0, None
        for v, g, d in self.entries:
            low += g
            off = max(need - low, low + d - need)
            if best is None or off < best[0]:
                best = (off, v)
        return best and best[1]


def gk_quantile(rows: DataFrame, share: float, eps: float) -> tuple[int, float | None, int]:
    """(n, value, entries): a summary per task, merged by one task from a row per task."""

    def each(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = RankSummary(eps / 2)
        for b in batches:
            s.add_sorted(sorted(b.column(0).to_pylist()))
        if s.n:
            v, g, d = zip(*s.entries, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array([s.n]), pa.array([list(v)], pa.list_(pa.float64())), pa.array([list(g)], pa.list_(pa.int64())), pa.array([list(d)], pa.list_(pa.int64()))], ["n", "v", "g", "d"])

    total = RankSummary(eps / 2)
    for r in rows.select("v").mapInArrow(each, "n long, v array<double>, g array<long>, d array<long>").toLocalIterator():
        total.merge(list(zip(r.v, r.g, r.d, strict=True)), r.n)
    return total.n, total.query(share), len(total.entries)


def sd_statistics(df: DataFrame, col: str, by: Sequence[str] = ()) -> DataFrame:
    """n, mean, sd (sample), sd_pop: the statistics that a single outlier can move without bound."""
    rows = normalise(df, col, by)
    return named(rows.groupBy(*keys(rows)).agg(F.count("v").alias("n"), F.avg("v").alias("mean"), F.stddev_samp("v").alias("sd"), F.stddev_pop("v").alias("sd_pop")), by)


def kll_mad(df: DataFrame, col: str, k: int = 200, by: Sequence[str] = ()) -> DataFrame:
    """n, median, mad by Spark's own rank sketch applied twice."""
    rows = normalise(df, col, by)
    of = lambda r, name: r.groupBy(*keys(r)).agg(F.count("v").alias("n"), F.expr(f"kll_sketch_get_quantile_double(kll_sketch_agg_double(v, {k}), 0.5D)").alias(name)).filter("n > 0")
    medians = of(rows, "median")
    mads = of(_deviations(rows, medians.drop("n")), "mad").drop("n")
    return named(_join(medians, mads, keys(rows)), by)
