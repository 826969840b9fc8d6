"""Dispersion charts: limits from historical subgroups, alarms, and samples until the first alarm."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .baselines import sd_statistics
from .exact import exact_mad
from .scan import mad_one_scan
from .two_scan import mad_two_scan

STATS = ("sd", "exact", "one_scan", "two_scan")


def subgroup_statistics(df: DataFrame, col: str, subgroup: Sequence[str], stat: str = "exact", eps: float = 0.01) -> DataFrame:
    """Per subgroup: n, stat."""
    if stat == "sd":
        s = sd_statistics(df, col, subgroup)
        return s.select(*subgroup, "n", F.col("sd").alias("stat"))
    of = {"exact": lambda: exact_mad(df, col, subgroup), "one_scan": lambda: mad_one_scan(df, col, eps, subgroup), "two_scan": lambda: mad_two_scan(df, col, eps, subgroup)}[stat]()
    return of.select(*subgroup, "n", F.col("mad").alias("stat"))


def control_limits(history: DataFrame, col: str, subgroup: Sequence[str], stat: str = "exact", width: float = 3.0, eps: float = 0.01) -> DataFrame:
    """cl, lcl, ucl: mean of the subgroup statistic and width of its standard deviations around it, not below 0."""
    s = subgroup_statistics(history, col, subgroup, stat, eps)
    m, d = F.avg("stat"), F.coalesce(F.stddev_samp("stat"), F.lit(0.0))
    return s.agg(m.alias("cl"), F.greatest(F.lit(0.0), m - width * d).alias("lcl"), (m + width * d).alias("ucl"))


def control_chart(new: DataFrame, col: str, subgroup: Sequence[str], limits: DataFrame, stat: str = "exact", eps: float = 0.01) -> DataFrame:
    """Per subgroup of new: n, stat, limits, alarm."""
    s = subgroup_statistics(new, col, subgroup, stat, eps).crossJoin(F.broadcast(limits))
    return s.withColumn("alarm", F.coalesce((F.col("stat") < F.col("lcl")) | (F.col("stat") > F.col("ucl")), F.lit(False)))


def samples_to_alarm(chart: DataFrame, order: Sequence[str]) -> DataFrame:
    """samples: the number of subgroups in order up to the first alarm; null without one. A chart has a row per subgroup."""
    at = F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(*order))
    return chart.withColumn("k", at).agg(F.min(F.when(F.col("alarm"), F.col("k"))).alias("samples"))


def individuals_limits(df: DataFrame, col: str, width: float = 3.0, scale: float = 1.4826) -> DataFrame:
    """cl, lcl, ucl for single values: median and scaled deviation."""
    return exact_mad(df, col).select(F.col("median").alias("cl"), (F.col("median") - width * scale * F.col("mad")).alias("lcl"), (F.col("median") + width * scale * F.col("mad")).alias("ucl"))
