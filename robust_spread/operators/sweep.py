"""Two scans at several accuracies and over overlapping groups at once: rows are counted in cells that every grid is made of.

A cell is a stretch of values that no grid of the first scans cuts. Its count, least and greatest value are all that first
scans need. Buckets of a second scan, zones included, are stretches of values too: a cell whose two ends fall into one bucket
falls there as a whole, and only rows of the other cells are read once more.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import bucket_index, bucket_sign, clamp_to_zones, ln_gamma_of
from ..functions.kernel import ln_gamma
from ..sources.shared import shared_folder, written
from .scan import finish
from .sketch import keys
from .two_scan import ZONES, plan_refinement

ENDS = ["cnt", "low", "high"]


def _same(a: str, b: str, by: Sequence[str]) -> Column:
    return F.expr(" AND ".join(f"{a}.{k} <=> {b}.{k}" for k in by) or "true")


def with_cell(values: DataFrame, grid: Sequence[float]) -> DataFrame:
    """Rows (k0.., v) with sgn and cell, the sum of v's indices in all grids: it changes where one of them does."""
    rows = values.withColumn("l", F.ln(F.abs("v")))  # null for 0
    cell = reduce(lambda a, b: a + b, [F.ceil(F.col("l") / F.lit(ln_gamma(e))) for e in grid])
    return rows.select(*values.columns, bucket_sign(F.col("v")).alias("sgn"), F.coalesce(cell, F.lit(0)).alias("cell"))


def count_cells(values: DataFrame, grid: Sequence[float]) -> DataFrame:
    """k0.., sgn, cell, cnt, low, high of rows (k0.., v)."""
    return with_cell(values, grid).groupBy(*keys(values), "sgn", "cell").agg(F.count(F.lit(1)).alias("cnt"), F.min("v").alias("low"), F.max("v").alias("high"))


def add_cells(cells: DataFrame) -> DataFrame:
    """Cells that come several times, as after keys were dropped or spread, added up."""
    return cells.groupBy(*keys(cells), "sgn", "cell").agg(F.sum("cnt").alias("cnt"), F.min("low").alias("low"), F.max("high").alias("high"))


def two_scans(values: DataFrame, cells: DataFrame, grid: Sequence[float], folder: str | None = None) -> DataFrame:
    """eps, k0.., n, mad, bound, branch, buckets as mad_two_scan has them, first_mad, first_bound and first_buckets of the
    first scan: of rows (k0.., v) whose cells of grid have been counted. The rows are read once more, unless no group needs it."""
    spark, by = values.sparkSession, keys(values)
    folder = folder or shared_folder(spark, "sweep")
    eps = f"k{len(by)}"  # the accuracy is one more key of the sketches
    table = spark.createDataFrame([(float(e), ln_gamma(e)) for e in grid], f"{eps} double, g double")
    at = cells.crossJoin(F.broadcast(table))
    sketch = at.groupBy(*by, eps, "sgn", bucket_index(F.col("low"), F.col("g")).alias("idx")).agg(F.sum("cnt").alias("cnt"), F.max("g").alias("g")).withColumn("far", F.col("idx"))
    plan = written(plan_refinement(finish(sketch, F.col("g")), F.col(eps)), folder, "plan")
    zero = F.col("branch") == "c"
    first = plan.select(*by, eps, "n", "branch", F.when(zero, 0.0).otherwise(F.col("mad")).alias("mad"), F.when(zero, 1.0).otherwise(F.col("bound")).alias("bound"), "buckets", F.col("mad").alias("first_mad"), F.col("bound").alias("first_bound"), F.col("buckets").alias("first_buckets"))
    own = written(plan.filter("branch = 'b'").select(*by, eps, ln_gamma_of(F.col("alpha2")).alias("g2"), *ZONES), folder, "own")
    if own.isEmpty():
        return first.withColumnRenamed(eps, "eps")
    zones = {z: F.col(f"o.{z}") for z in ZONES}
    bucket = lambda v: F.struct(bucket_sign(v).alias("sgn"), bucket_index(v, F.col("o.g2")).alias("idx"))
    ends = cells.alias("c").join(F.broadcast(own).alias("o"), _same("c", "o", by)).select("c.*", "o." + eps, "o.g2", *[f"o.{z}" for z in ZONES], bucket(clamp_to_zones(F.col("c.low"), zones)).alias("one"), bucket(clamp_to_zones(F.col("c.high"), zones)).alias("two"))
    ends = written(ends, folder, "ends")
    whole = ends.filter("one = two").groupBy(*by, eps, "g2", "one.sgn", "one.idx").agg(F.sum("cnt").alias("cnt"))
    cut = ends.filter("one <> two").select(*by, "sgn", "cell", eps, "g2", *ZONES)
    rows = with_cell(values, grid).alias("r").join(F.broadcast(cut).alias("o"), _same("r", "o", [*by, "sgn", "cell"]))
    again = rows.select(*[f"r.{k}" for k in by], f"o.{eps}", "o.g2", bucket(clamp_to_zones(F.col("r.v"), zones)).alias("b")).groupBy(*by, eps, "g2", "b.sgn", "b.idx").agg(F.count(F.lit(1)).alias("cnt"))
    sketch = whole.unionByName(again).groupBy(*by, eps, "g2", "sgn", "idx").agg(F.sum("cnt").alias("cnt")).withColumn("far", F.col("idx"))
    sketch = written(sketch, folder, "sketch2")
    second = finish(sketch, F.col("g2")).select(*by, eps, F.col("mad").alias("mad2"), F.col("bound").alias("bound2"), F.col("buckets").alias("buckets2"))
    both = first.alias("f").join(second.alias("s"), _same("f", "s", [*by, eps]), "left")
    final = lambda c: F.coalesce(f"s.{c}2", f"f.{c}").alias(c)
    out = both.select(F.col(f"f.{eps}").alias("eps"), *[f"f.{k}" for k in by], "f.n", "f.branch", final("mad"), final("bound"), final("buckets"), "f.first_mad", "f.first_bound", "f.first_buckets")
    return written(out, folder, "found")
