"""Accuracy and cost: relative error, bounds kept, time, bytes, buckets, scans."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .sketch import BUCKET_BYTES, HEADER_BYTES


def relative_error(estimate: Column, exact: Column) -> Column:
    """|estimate - exact| / exact; infinity where only the exact value is 0, and 0 where both are."""
    return F.when(exact != 0, F.abs(estimate - exact) / exact).when(estimate == 0, F.lit(0.0)).otherwise(F.lit(float("inf")))


def with_error(estimates: DataFrame, exact: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """estimates (mad, bound) with exact_mad, error and bound_holds; groups that only one side has stay, with nulls."""
    e = exact.select(*[F.col(k).alias(f"e_{k}") for k in by], F.col("mad").alias("exact_mad"))
    on = F.expr(" AND ".join(f"{k} <=> e_{k}" for k in by) or "true")
    both = estimates.join(e, on, "full_outer" if by else "inner")
    return both.select(*[F.coalesce(k, f"e_{k}").alias(k) for k in by], *[c for c in estimates.columns if c not in by], "exact_mad").withColumn("error", relative_error(F.col("mad"), F.col("exact_mad"))).withColumn("bound_holds", F.col("error") <= F.col("bound") * (1 + 1e-9))


def time_runs(make: Callable[[], DataFrame], runs: int = 10) -> list[float]:
    """Seconds of each run, planning included; results go to a sink that keeps nothing."""
    out = []
    for _ in range(runs):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - t)
    return out


def sketch_bytes(buckets: int) -> int:
    return HEADER_BYTES + BUCKET_BYTES * buckets


def exact_bytes(n: int) -> int:
    return 8 * n


def rank_error(below: Column, upto: Column, n: Column, share: float = 0.5) -> Column:
    """How far, as a share of n, the ranks of a value lie from share of n: below values are less than it, upto no greater."""
    need = F.greatest(F.ceil(share * n), F.lit(1))
    return F.greatest(F.lit(0), below + 1 - need, need - upto) / n


def ratio_table(exact_s: float, exact_b: int, s: float, b: int) -> dict[str, float]:
    return {"speed_up": round(exact_s / s, 2), "memory_ratio": round(exact_b / b, 1)}
