"""Outlier rules on a centre and a spread, their scores, and other uses of (median, deviation)."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import ln_gamma_of
from ..sources.tables import as_double
from .baselines import sd_statistics
from .exact import exact_mad
from .scan import mad_one_scan
from .two_scan import mad_two_scan

SPREADS = ("sd", "exact", "one_scan", "two_scan")


def centre_and_spread(df: DataFrame, col: str, spread: str = "two_scan", by: Sequence[str] = (), eps: float = 0.01) -> DataFrame:
    """Per group: center, spread. sd is (mean, sample deviation); exact uses the exact median; the others the middle of the
    median's bucket, which the scans have found, on the grid of the last one: within eps of the median at least."""
    if spread == "sd":
        s = sd_statistics(df, col, by)
        return s.select(*by, F.col("mean").alias("center"), F.col("sd").alias("spread"))
    if spread == "exact":
        return exact_mad(df, col, by).select(*by, F.col("median").alias("center"), F.col("mad").alias("spread"))
    if spread not in SPREADS:
        raise ValueError(f"spread is one of {SPREADS}")
    if spread == "one_scan":
        found = mad_one_scan(df, col, eps, by).withColumn("ln_g", ln_gamma_of(eps))
    else:
        found = mad_two_scan(df, col, eps, by)
        found = found.withColumn("ln_g", F.when(F.col("scans") == 2, ln_gamma_of(F.col("alpha2"))).otherwise(ln_gamma_of(eps)))
    center = F.when(F.col("p_sgn") == 0, F.lit(0.0)).otherwise(F.col("p_sgn") * 2 * F.exp(F.col("p_idx") * F.col("ln_g")) / (F.exp("ln_g") + 1))
    return found.select(*by, center.alias("center"), F.col("mad").alias("spread"))


def with_stats(df: DataFrame, stats: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Rows with center and spread of their group; stats has a row per group."""
    if not by:
        return df.crossJoin(F.broadcast(stats))
    return df.alias("d").join(stats.alias("s"), F.expr(" AND ".join(f"d.{k} <=> s.{k}" for k in by)), "left").select("d.*", "s.center", "s.spread")


def is_outlier(v: Column, k: float, scale: float = 1.0) -> Column:
    return F.coalesce(F.abs(v - F.col("center")) > k * scale * F.col("spread"), F.lit(False))


def k_sigma_outliers(df: DataFrame, col: str, k: float, spread: str = "two_scan", by: Sequence[str] = (), scale: float = 1.0, eps: float = 0.01) -> DataFrame:
    """df with center, spread and outlier: farther from the centre than k times scale times the spread. Null is none."""
    return with_stats(df, centre_and_spread(df, col, spread, by, eps), by).withColumn("outlier", is_outlier(as_double(df, col), k, scale))


def detection_scores(flags: DataFrame, truth: str = "truth", flag: str = "outlier", by: Sequence[str] = ()) -> DataFrame:
    """tp, fp, fn, precision, recall, f1; a ratio without cases is null."""
    t, f = F.col(truth), F.col(flag)
    c = flags.groupBy(*by).agg(F.count_if(t & f).alias("tp"), F.count_if(~t & f).alias("fp"), F.count_if(t & ~f).alias("fn"))
    ratio = lambda a, b: a / F.nullif(b.cast("double"), F.lit(0.0))
    return c.withColumns({"precision": ratio(F.col("tp"), F.col("tp") + F.col("fp")), "recall": ratio(F.col("tp"), F.col("tp") + F.col("fn")), "f1": ratio(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn"))})


def robust_z(df: DataFrame, col: str, spread: str = "exact", by: Sequence[str] = (), eps: float = 0.01) -> DataFrame:
    """df with z = (value - center) / spread, null where the spread is 0."""
    return with_stats(df, centre_and_spread(df, col, spread, by, eps), by).withColumn("z", (as_double(df, col) - F.col("center")) / F.nullif(F.col("spread"), F.lit(0.0)))


def cauchy_score(df: DataFrame, col: str, spread: str = "exact", eps: float = 0.01) -> DataFrame:
    """df with p: the upper tail of a Cauchy law with median and deviation as location and scale."""
    return robust_z(df, col, spread, (), eps).withColumn("p", 0.5 - F.atan("z") / F.pi())


def defect_labels(df: DataFrame, col: str, k: float = 3.0, by: Sequence[str] = (), spread: str = "exact") -> DataFrame:
    """df with defective: above median + k deviations, for unlabelled training data."""
    return with_stats(df, centre_and_spread(df, col, spread, by), by).withColumn("defective", F.coalesce(as_double(df, col) > F.col("center") + k * F.col("spread"), F.lit(False)))


def noise_threshold(df: DataFrame, col: str, k: float = 3.0, scale: float = 1.4826, by: Sequence[str] = ()) -> DataFrame:
    """Per group: the size below which a value counts as noise, k scaled deviations."""
    return exact_mad(df, col, by).select(*by, (k * scale * F.col("mad")).alias("threshold"))


def location_interval(df: DataFrame, col: str, z: float = 1.96, scale: float = 1.4826, by: Sequence[str] = ()) -> DataFrame:
    """Per group: median and a normal interval of it from the scaled deviation; 1.2533 is the median's relative error."""
    half = z * 1.2533 * scale * F.col("mad") / F.sqrt("n")
    return exact_mad(df, col, by).select(*by, "median", (F.col("median") - half).alias("low"), (F.col("median") + half).alias("high"))


def concentration(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """name, n, median, mad, ratio = mad / |median| of several columns in one pass over a stacked form."""
    stacked = df.select(F.explode(F.array(*[F.struct(F.lit(c).alias("name"), F.col(c).cast("double").alias("value")) for c in cols])).alias("s")).select("s.*")
    return exact_mad(stacked, "value", ["name"]).withColumn("ratio", F.col("mad") / F.nullif(F.abs("median"), F.lit(0.0)))


def value_range(df: DataFrame, col: str, k: float, spread: str, scale: float = 1.0) -> DataFrame:
    """low, high: the band that the rule accepts."""
    s = centre_and_spread(df, col, spread)
    return s.select((F.col("center") - k * scale * F.col("spread")).alias("low"), (F.col("center") + k * scale * F.col("spread")).alias("high"))

