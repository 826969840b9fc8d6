"""Reading tables, turning columns into plain doubles, derived columns, and the store of daily sketches."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def read_any(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """User data in parquet, csv, json, orc or text."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def as_double(df: DataFrame, col: str | Column, origin: str | None = None) -> Column:
    """A column as double. Dates and timestamps become seconds since origin, intervals seconds; booleans are refused.

    Seconds since the epoch would be concentrated far from zero, where logarithmic buckets are coarse; hence origin.
    """
    c = F.col(col) if isinstance(col, str) else col
    kind = df.select(c.alias("v")).schema["v"].dataType
    if isinstance(kind, T.BooleanType):
        raise TypeError("cast a boolean column to a number first")
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        if origin is None:
            raise TypeError("a date or timestamp needs an origin")
        return (F.unix_micros(c.cast("timestamp")) - F.unix_micros(F.lit(origin).cast("timestamp"))) / 1e6
    if isinstance(kind, T.DayTimeIntervalType):
        return F.expr(f"extract(DAY FROM {col}) * 86400D + extract(HOUR FROM {col}) * 3600D + extract(MINUTE FROM {col}) * 60D + extract(SECOND FROM {col})").cast("double")
    if isinstance(kind, T.ArrayType):
        raise TypeError("explode an array column first")
    return c.cast("double")


def normalise(df: DataFrame, col: str | Column, by: Sequence[str] = (), nonfinite: str = "drop", origin: str | None = None) -> DataFrame:
    """(k0.., v): keys and finite values. Null is dropped; NaN and infinities are dropped or, with 'raise', refused."""
    if nonfinite not in ("drop", "raise"):
        raise ValueError("nonfinite is 'drop' or 'raise'")
    rows = df.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(by)], as_double(df, col, origin).alias("v")).filter("v IS NOT NULL")
    finite = ~F.isnan("v") & (F.abs("v") < F.lit(float("inf")))
    if nonfinite == "drop":
        return rows.filter(finite)
    return rows.withColumn("v", F.when(finite, F.col("v")).otherwise(F.raise_error(F.lit("a value is NaN or infinite"))))


def value_counts(df: DataFrame, col: str, by: Sequence[str] = ()) -> DataFrame:
    """n, n_null, n_nonfinite per group: what normalise drops."""
    v = as_double(df, col)
    odd = F.isnan("v") | (F.abs("v") == F.lit(float("inf")))
    return df.select(*by, v.alias("v")).groupBy(*by).agg(F.count_if(F.col("v").isNotNull() & ~odd).alias("n"), F.count_if(F.col("v").isNull()).alias("n_null"), F.count_if(odd).alias("n_nonfinite"))


#: Multipliers and modulus of the derived uniform numbers, the same in Spark and in SQL.
U1 = "((CAST(l_orderkey AS BIGINT)*7919 + l_linenumber*104729 + CAST(l_partkey AS BIGINT)*31) % 1000003 + 0.5D) / 1000003"
U2 = "((CAST(l_orderkey AS BIGINT)*15485863 + CAST(l_suppkey AS BIGINT)*32452843 + CAST(l_partkey AS BIGINT)*49979687) % 1000003 + 0.5D) / 1000003"
Z = f"sqrt(-2*ln({U1})) * cos(2*pi()*({U2}))"
DERIVED = {"pareto": f"1/(1-{U1})", "norm": f"10+{Z}", "central": f"1+0.0015D*{Z}", "constant": "2.0D"}
DERIVED_EPS = {"pareto": 0.01, "norm": 0.003, "central": 0.0001, "constant": 0.01}


def derived(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One column x over lineitem's keys that stands in for a synthetic set."""
    return load(spark, sf_dir, "lineitem").selectExpr(f"{DERIVED[name]} AS x")


def generated(spark: SparkSession, name: str, n: int) -> DataFrame:
    """The same formulas over spark.range(n), for any size."""
    ids = spark.range(n).selectExpr("id AS l_orderkey", "CAST(id % 7 + 1 AS INT) AS l_linenumber", "id * 13 % 200003 AS l_partkey", "id * 17 % 10007 AS l_suppkey")
    return ids.selectExpr(f"{DERIVED[name]} AS x")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with ts as a timestamp with zone: as stored it has none, which watermarks refuse."""
    return load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def save_sketch(sketch: DataFrame, path: str, day: str = "k0") -> None:
    """Stores a sketch keyed by day, one folder per day; a day that is written again replaces its own."""
    sketch.withColumnRenamed(day, "day").write.option("partitionOverwriteMode", "dynamic").mode("overwrite").partitionBy("day").parquet(path)


def stored_sketch(spark: SparkSession, path: str, day: str = "k0") -> DataFrame:
    return spark.read.parquet(path).withColumnRenamed("day", day)
