"""Choosing the accuracy from a sample, so that a second scan can reach it."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernel import ln_gamma
from ..sources.tables import normalise
from .scan import finish, named
from .sketch import bucket_counts, keys
from .two_scan import plan_refinement

#: Accuracies tried.
GRID = (0.05, 0.02, 0.01, 0.005, 0.003, 0.001, 0.0005, 0.0001)


def branches(df: DataFrame, col: str, grid: Sequence[float] = GRID, by: Sequence[str] = ()) -> DataFrame:
    """Per group and accuracy of grid: scan-1 mad, bound and the branch that two scans would take. One pass over df.

    Rows are counted under all accuracies at once, which multiplies rows before the count, not after the shuffle.
    """
    values = normalise(df, col, by)
    spark = df.sparkSession
    n = len(keys(values))
    table = spark.createDataFrame([(float(e), ln_gamma(e)) for e in grid], "eps double, g double")
    rows = values.crossJoin(F.broadcast(table)).withColumnRenamed("eps", f"k{n}")
    sketch = bucket_counts(rows.select(*[f"k{i}" for i in range(n + 1)], "v", "g"), F.col("g"))
    sketch = sketch.join(F.broadcast(table.withColumnRenamed("eps", f"k{n}")), f"k{n}")
    scan1 = finish(sketch, F.col("g"))
    plan = plan_refinement(scan1.withColumn("eps", F.col(f"k{n}")), F.col("eps"))
    return named(plan.select(*keys(values), "eps", "n", "mad", "bound", "beta", "branch", "buckets"), by)


def choose_eps(df: DataFrame, col: str, grid: Sequence[float] = GRID, fraction: float = 0.1, seed: int = 7, by: Sequence[str] = ()) -> DataFrame:
    """Per group: the largest accuracy of grid that a sample of the rows does not end in branch c; null if all do."""
    found = branches(df.sample(fraction=fraction, seed=seed) if fraction < 1 else df, col, grid, by)
    return found.groupBy(*by).agg(F.max(F.when(F.col("branch") != "c", F.col("eps"))).alias("eps"))
