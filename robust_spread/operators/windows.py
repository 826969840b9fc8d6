"""Deviation over days, rolling days, sessions, and limits as of an earlier time: all from sketches of small spans."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import ln_gamma_of
from .scan import RESULT, finish, mad_one_scan
from .sketch import build_sketch, merge_sketches


def daily_sketch(df: DataFrame, col: str, ts: str, alpha: float) -> DataFrame:
    """k0 = day. Every row is counted once, whatever windows are asked for later."""
    return build_sketch(df.withColumn("day_", F.to_date(ts)), col, alpha, ["day_"])


def rolling_mad(daily: DataFrame, alpha: float, days: int = 7) -> DataFrame:
    """day and RESULT over the days up to it, for days that have values: each day's counts go to the days they serve."""
    has = daily.select("k0").distinct()
    given = daily.withColumn("to", F.explode(F.sequence(F.lit(0), F.lit(days - 1)))).withColumn("k0", F.date_add("k0", F.col("to"))).drop("to")
    found = finish(merge_sketches(given.join(has, "k0", "left_semi")), ln_gamma_of(alpha))
    return found.select(F.col("k0").alias("day"), *RESULT)


def sessions(df: DataFrame, user: str, ts: str, gap_s: int = 1800) -> DataFrame:
    """df with session: a running number per user, a new one after gap_s seconds without a row."""
    w = Window.partitionBy(user).orderBy(ts)
    new = F.coalesce(F.unix_micros(F.col(ts)) - F.unix_micros(F.lag(ts).over(w)) > gap_s * 1_000_000, F.lit(True))
    return df.withColumn("new_", new.cast("int")).withColumn("session", F.sum("new_").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("new_")


def session_mad(df: DataFrame, col: str, user: str, ts: str, alpha: float, gap_s: int = 1800) -> DataFrame:
    return mad_one_scan(sessions(df, user, ts, gap_s), col, alpha, [user, "session"])


def as_of(left: DataFrame, right: DataFrame, ts: str, values: list[str], by: list[str] = ()) -> DataFrame:
    """left with the values of the latest right row strictly before it, per key; null where there is none.

    One sort of both sides together per key and no join. Without keys, time is cut into days: the last values of a day go
    to the next ones through a table of a row per day, so that no task sorts everything.
    """
    cut = [F.to_date(ts)] if not by else []
    l_cols = left.columns
    both = left.select(*by, ts, F.struct(*l_cols).alias("l_"), F.lit(None).cast(right.select(F.struct(*values).alias("x")).schema["x"].dataType).alias("r_"), F.lit(0).alias("tag_")).unionByName(
        right.select(*by, ts, F.lit(None).cast(left.select(F.struct(*l_cols).alias("x")).schema["x"].dataType).alias("l_"), F.struct(*values).alias("r_"), F.lit(1).alias("tag_"))
    )
    part = [*by, *cut]
    w = Window.partitionBy(*part).orderBy(ts, "tag_").rowsBetween(Window.unboundedPreceding, 0)
    here = both.withColumn("part_", F.to_date(ts)).withColumn("last_", F.last("r_", ignorenulls=True).over(w))
    if by:
        return here.filter("tag_ = 0").select("l_.*", *[F.col(f"last_.{v}").alias(v) for v in values])
    days = right.groupBy(F.to_date(ts).alias("day_")).agg(F.max_by(F.struct(*values), ts).alias("end_"))
    every = left.select(F.to_date(ts).alias("day_")).distinct().join(days, "day_", "full_outer")
    before = Window.partitionBy(F.lit(0)).orderBy("day_").rowsBetween(Window.unboundedPreceding, -1)
    carried = every.select("day_", F.last("end_", ignorenulls=True).over(before).alias("carried_"))
    out = here.filter("tag_ = 0").join(carried, F.col("part_") == F.col("day_"), "left").withColumn("last_", F.coalesce("last_", "carried_"))
    return out.select("l_.*", *[F.col(f"last_.{v}").alias(v) for v in values])
