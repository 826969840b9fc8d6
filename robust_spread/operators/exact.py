"""Exact deviation: two order statistics, by aggregates or, for data of any size, by ranks over range partitions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import bucket_index, bucket_sign, ln_gamma_of
from ..sources.shared import shared_folder, written
from ..sources.tables import normalise
from .scan import named
from .sketch import keys

#: Engine 'narrow': accuracy of the first buckets, cells into which a bucket is cut again, groups whose bounds are broadcast.
FIRST, CELLS, MOST_BROADCAST = 0.001, 1 << 14, 200_000
#: Rows of open buckets are written apart where they are at most this share of all.
FEW = 0.125


def _median(rows: DataFrame, median: str) -> DataFrame:
    of = F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY v)" if median == "lower" else "percentile(v, 0.5)")
    return rows.groupBy(*keys(rows)).agg(F.count("v").alias("n"), of.alias("median"))


def _deviations(rows: DataFrame, medians: DataFrame) -> DataFrame:
    by = keys(rows)
    if not by:
        return rows.crossJoin(F.broadcast(medians)).select(F.abs(F.col("v") - F.col("median")).alias("v"))
    on = " AND ".join(f"r.{k} <=> m.{k}" for k in by)
    return rows.alias("r").join(medians.alias("m"), F.expr(on)).select(*[f"r.{k}" for k in by], F.abs(F.col("r.v") - F.col("m.median")).alias("v"))


def exact_mad(df: DataFrame, col: str, by: Sequence[str] = (), median: str = "lower", engine: str = "aggregate") -> DataFrame:
    """Per group: n, median, mad. median 'lower' takes the element of rank (n + 1) div 2, 'interpolated' the mean of two.

    engine 'aggregate' keeps a count per distinct value and group in memory; 'rank' (no keys, lower median) sorts by range,
    counts each partition and reads one element, so that no task holds more than its partition; 'narrow' (lower median)
    counts in buckets and cuts the one that holds the rank until a single value is left, so that tasks hold buckets only,
    however many distinct values there are. No values, no row.
    """
    rows = normalise(df, col, by)
    if engine == "narrow":
        if median != "lower":
            raise ValueError("engine 'narrow' takes lower medians")
        return named(by_narrowing(rows), by)
    if engine == "rank":
        if by or median != "lower":
            raise ValueError("engine 'rank' takes the lower median of a whole column")
        return _by_rank(rows)
    medians = _median(rows, median).filter("n > 0")
    mads = _median(_deviations(rows, medians.select(*keys(rows), "median")), median).filter("n > 0").withColumnRenamed("median", "mad")
    if not by:
        return medians.crossJoin(mads.select("mad"))
    on = " AND ".join(f"a.{k} <=> b.{k}" for k in keys(rows))
    return named(medians.alias("a").join(mads.alias("b"), F.expr(on)).select("a.*", "b.mad"), by)


def element_of_rank(rows: DataFrame, folder: str, name: str, share: float = 0.5) -> tuple[int, float | None]:
    """(n, element of rank ceil(share n)) of column v: range partitions, their counts, one element."""
    sorted_rows = written(rows.repartitionByRange("v").sortWithinPartitions("v").select("v", F.spark_partition_id().alias("part")), folder, name)
    sizes = sorted(((r.part, r.n) for r in sorted_rows.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()))  # a row per partition
    n = sum(s for _, s in sizes)
    need = max(1, -(-int(n * share * 2) // 2) if share != 0.5 else (n + 1) // 2)
    for part, size in sizes:
        if need <= size:
            at = F.row_number().over(Window.partitionBy("part").orderBy("v"))
            return n, sorted_rows.filter(F.col("part") == part).withColumn("r", at).filter(F.col("r") == need).first().v
        need -= size
    return 0, None


def _by_rank(rows: DataFrame) -> DataFrame:
    spark, folder = rows.sparkSession, shared_folder(rows.sparkSession, "exact_rank")
    n, median = element_of_rank(rows, folder, "values")
    if not n:
        return spark.createDataFrame([], "n long, median double, mad double")
    _, mad = element_of_rank(rows.select(F.abs(F.col("v") - F.lit(median)).alias("v")), folder, "deviations")
    return spark.createDataFrame([(n, median, mad)], "n long, median double, mad double")


def _holding(buckets: DataFrame, by: list[str]) -> DataFrame:
    """Of buckets (by.., at.., cnt, low, high; need, if known) the one per group that holds the lower median's rank: by.., n,
    need (the rank within it), cnt, low, high. Buckets are intervals, so their least values give their order."""
    group = Window.partitionBy(*(by or [F.lit(0)]))
    rows = buckets.withColumn("upto", F.sum("cnt").over(group.orderBy("low").rowsBetween(Window.unboundedPreceding, 0)))
    if "need" not in buckets.columns:
        rows = rows.withColumn("n", F.sum("cnt").over(group)).withColumn("need", F.expr("(n + 1) DIV 2"))
    rows = rows.filter((F.col("upto") >= F.col("need")) & (F.col("upto") - F.col("cnt") < F.col("need")))
    return rows.select(*by, "n", (F.col("need") - F.col("upto") + F.col("cnt")).alias("need"), "cnt", "low", "high")


def _between(rows: DataFrame, state: DataFrame, by: list[str], few: bool) -> DataFrame:
    """Rows that lie in their group's open bucket, with the bucket's columns."""
    on = " AND ".join([f"r.{k} <=> s.{k}" for k in by] + ["r.v >= s.low", "r.v <= s.high"])
    side = state.alias("s")
    return rows.alias("r").join(F.broadcast(side) if few else side, F.expr(on)).select(*[f"r.{k}" for k in by], "r.v", "s.n", "s.need", "s.low", "s.high")


def lower_medians(rows: DataFrame, folder: str, name: str, counted: DataFrame | None = None) -> DataFrame:
    """k0.., n, median of rows (k0.., v): counts per bucket, least and greatest value of each, then the same within the
    bucket that holds the rank, in cells of equal width, until its least and greatest value are one.

    counted (k0.., cnt, low, high): buckets of these rows that were counted before, of any kind that does not overlap.
    """
    by = keys(rows)
    bucket = [bucket_sign(F.col("v")).alias("sgn"), bucket_index(F.col("v"), ln_gamma_of(FIRST)).alias("idx")]
    ends = [F.count(F.lit(1)).alias("cnt"), F.min("v").alias("low"), F.max("v").alias("high")]
    if counted is None:
        counted = rows.select(*by, "v", *bucket).groupBy(*by, "sgn", "idx").agg(*ends)
    state = written(_holding(counted, by), folder, f"{name}0")
    done = [state.filter("low = high")]
    state, turn = state.filter("low < high"), 0
    while (left := state.agg(F.count(F.lit(1)).alias("groups"), F.sum("cnt").alias("cnt"), F.sum("n").alias("n")).first()).groups:
        turn += 1
        few = left.groups <= MOST_BROADCAST
        inside = _between(rows, state, by, few)
        if left.cnt <= FEW * left.n:  # the rest of the turns reads these only
            rows = written(inside.select(*by, "v"), folder, f"{name}_rows{turn}")
            inside = _between(rows, state, by, few)
        cell = F.floor((F.col("v") - F.col("low")) / (F.col("high") - F.col("low")) * CELLS)  # rounds, but never falls as v rises
        cut = inside.select(*by, "n", "need", cell.alias("cell"), "v").groupBy(*by, "cell").agg(F.first("n").alias("n"), F.first("need").alias("need"), *ends)
        found = written(_holding(cut, by), folder, f"{name}{turn}")
        done.append(found.filter("low = high"))
        state = found.filter("low < high")
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return written(out.select(*by, "n", F.col("low").alias("median")), folder, name)


def by_narrowing(rows: DataFrame, counted: DataFrame | None = None) -> DataFrame:
    """k0.., n, median, mad of rows (k0.., v), finite; counted as lower_medians() takes it."""
    folder, by = shared_folder(rows.sparkSession, "exact_narrow"), keys(rows)
    medians = lower_medians(rows, folder, "medians", counted)
    mads = lower_medians(_deviations(rows, medians.select(*by, "median")), folder, "mads").select(*by, F.col("median").alias("mad"))
    if not by:
        return medians.crossJoin(mads)
    on = " AND ".join(f"a.{k} <=> b.{k}" for k in by)
    return medians.alias("a").join(mads.alias("b"), F.expr(on)).select("a.*", "b.mad")


def exact_small_groups(df: DataFrame, col: str, by: Sequence[str], most: int = 10_000) -> DataFrame:
    """Per group of at most most values: n, median, mad, from the group's sorted array; larger groups are left out.

    For very many tiny groups, where a sketch has no fewer rows than the data. The bound keeps every array small.
    """
    rows = normalise(df, col, by)
    ks = keys(rows)
    small = rows.groupBy(*ks).agg(F.count("v").alias("n")).filter(F.col("n") <= most)
    on = " AND ".join(f"r.{k} <=> s.{k}" for k in ks)
    held = rows.alias("r").join(small.alias("s"), F.expr(on)).groupBy(*[F.col(f"r.{k}").alias(k) for k in ks]).agg(F.sort_array(F.collect_list("v")).alias("a"))
    middle = lambda a: F.element_at(a, F.floor((F.size(a) + 1) / 2).cast("int"))
    held = held.withColumn("median", middle(F.col("a"))).withColumn("d", F.sort_array(F.transform("a", lambda x: F.abs(x - F.col("median")))))
    return named(held.select(*ks, F.size("a").cast("long").alias("n"), "median", middle(F.col("d")).alias("mad")), by)
