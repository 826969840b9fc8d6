"""Log-bucket sketches: rows (k0.., sgn, idx, far, cnt). Building is a grouped count, merging a grouped sum."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import Number, bucket_index, bucket_sign, ln_gamma_of
from ..sources.tables import normalise

#: Bytes of a serialised sketch: index and count of a bucket, and what a sketch has besides.
BUCKET_BYTES, HEADER_BYTES = 12, 40


def keys(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c[0] == "k" and c[1:].isdigit()]


def _add(rows: DataFrame, by: Sequence[str], count: Column) -> DataFrame:
    far = F.when(F.col("sgn") < 0, F.max("far")).otherwise(F.min("far"))
    return rows.groupBy(*by, "sgn", "idx").agg(count.alias("cnt"), far.alias("far")).select(*by, "sgn", "idx", "far", "cnt")


def bucket_counts(values: DataFrame, ln_g: Number) -> DataFrame:
    """Sketch of rows (k0.., v); ln_g may be a column. Counts are made before the shuffle, which gets a row per bucket."""
    by = keys(values)
    rows = values.select(*by, bucket_sign(F.col("v")).alias("sgn"), bucket_index(F.col("v"), ln_g).alias("idx"))
    return rows.groupBy(*by, "sgn", "idx").agg(F.count(F.lit(1)).alias("cnt")).select(*by, "sgn", "idx", F.col("idx").alias("far"), "cnt")


def build_sketch(df: DataFrame, col: str | Column, alpha: float, by: Sequence[str] = (), max_buckets: int | None = None, nonfinite: str = "drop") -> DataFrame:
    sketch = bucket_counts(normalise(df, col, by, nonfinite), ln_gamma_of(alpha))
    return collapse(sketch, max_buckets) if max_buckets else sketch


def merge_sketches(*sketches: DataFrame, alphas: Sequence[float] = ()) -> DataFrame:
    """Sum of sketches of one accuracy; alphas, if given, are checked to be equal."""
    if len(set(alphas)) > 1:
        raise ValueError("sketches of different accuracy cannot be merged")
    rows = sketches[0]
    for s in sketches[1:]:
        rows = rows.unionByName(s)
    return _add(rows, keys(rows), F.sum("cnt"))


def coarsen(sketch: DataFrame, by: Sequence[str]) -> DataFrame:
    """The sketch of the union over the keys that by leaves out."""
    return _add(sketch, by, F.sum("cnt"))


def nested(sketch: DataFrame, factor: int) -> DataFrame:
    """The sketch whose gamma is this one's to the power factor, exactly: index i falls into ceil(i / factor)."""
    up = lambda c: F.ceil(F.col(c) / factor).cast("long")
    return _add(sketch.withColumn("idx", up("idx")).withColumn("far", up("far")), keys(sketch), F.sum("cnt"))


def collapse(sketch: DataFrame, max_buckets: int) -> DataFrame:
    """At most max_buckets per key and sign: buckets nearest zero are folded on the positive side, those farthest from
    zero on the negative side, so that the lowest values lose resolution. far keeps how far the folded bucket reaches."""
    by = keys(sketch)
    group = Window.partitionBy(*by, "sgn")
    rank = F.row_number().over(group.orderBy((F.col("sgn") * F.col("idx")).desc()))
    ranked = sketch.withColumn("r", rank)
    last = F.max(F.when(F.col("r") == max_buckets, F.col("idx"))).over(group)
    folded = ranked.withColumn("idx", F.when(F.col("r") > max_buckets, last).otherwise(F.col("idx"))).drop("r")
    return _add(folded, by, F.sum("cnt"))


def ordered(sketch: DataFrame) -> Window:
    """All buckets of a key in value order, by integers only."""
    return Window.partitionBy(*(keys(sketch) or [F.lit(0)])).orderBy("sgn", F.col("sgn") * F.col("idx"))


def sketch_size(sketch: DataFrame) -> DataFrame:
    """buckets and bytes per key."""
    by = keys(sketch)
    return sketch.groupBy(*by).agg(F.count(F.lit(1)).alias("buckets")).withColumn("bytes", F.lit(HEADER_BYTES) + BUCKET_BYTES * F.col("buckets"))


def sketch_quantiles(sketch: DataFrame, probabilities: Sequence[float], alpha: float) -> DataFrame:
    """k0.., q, value: values at ranks ceil(q n), each within alpha of a value of that rank."""
    by = keys(sketch)
    run = sketch.withColumn("upto", F.sum("cnt").over(ordered(sketch).rowsBetween(Window.unboundedPreceding, 0)))
    run = run.withColumn("n", F.sum("cnt").over(Window.partitionBy(*(by or [F.lit(0)]))))
    asked = run.withColumn("q", F.explode(F.array(*[F.lit(float(q)) for q in probabilities])))
    need = F.greatest(F.ceil(F.col("q") * F.col("n")), F.lit(1))
    at = asked.filter((F.col("upto") >= need) & (F.col("upto") - F.col("cnt") < need))
    ln_g = ln_gamma_of(alpha)
    value = F.when(F.col("sgn") == 0, F.lit(0.0)).otherwise(F.col("sgn") * 2 * F.exp(F.col("idx") * ln_g) / (F.exp(ln_g) + 1))
    return at.select(*by, "q", value.alias("value"))


def sketch_arrays(sketch: DataFrame) -> DataFrame:
    """k0.., sketch: array<struct<sgn, idx, cnt>>, for functions that take a whole small sketch."""
    return sketch.groupBy(*keys(sketch)).agg(F.sort_array(F.collect_list(F.struct("sgn", "idx", "cnt"))).alias("sketch"))


def sketch_maps(sketch: DataFrame) -> DataFrame:
    """k0.., sgn, sketch: map from index to count."""
    return sketch.groupBy(*keys(sketch), "sgn").agg(F.map_from_entries(F.collect_list(F.struct("idx", "cnt"))).alias("sketch"))


def add_maps(a: Column, b: Column) -> Column:
    """Sum of two sketches in map form."""
    return F.map_zip_with(a, b, lambda _, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))


def histogram_equal_width(df: DataFrame, col: str, bins: int) -> DataFrame:
    """bin, low, n of bins of equal width between the least and the largest value; the largest falls into the last bin."""
    rows = normalise(df, col)
    ends = rows.agg(F.min("v").alias("least"), F.max("v").alias("most"))
    width = (F.col("most") - F.col("least")) / bins
    at = F.when(F.col("most") == F.col("least"), F.lit(1)).otherwise(F.least(F.lit(bins), F.floor((F.col("v") - F.col("least")) / F.nullif(width, F.lit(0.0))) + 1))
    return rows.crossJoin(F.broadcast(ends)).groupBy(at.cast("int").alias("bin")).agg(F.min(F.col("least") + width * (at - 1)).alias("low"), F.count(F.lit(1)).alias("n"))
