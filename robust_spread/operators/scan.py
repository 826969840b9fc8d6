"""One scan: find the buckets p and q of a sketch, bracket the deviation, estimate it with its own error bound.

All of it is windows over the key on the sketch's rows, a few thousand per key; the data is never sorted.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import Number, alpha_from, bracket_high, bracket_low, bucket_high, bucket_low, ln_gamma_of, mad_bound, mad_estimate
from .sketch import build_sketch, keys

RESULT = ["n", "mad", "bound", "mad_lo", "mad_hi", "p_sgn", "p_idx", "q_sgn", "q_idx", "buckets", "collapsed"]


def locate(sketch: DataFrame, ln_g: Number) -> DataFrame:
    """One row per key: k0.., n, buckets, collapsed, ln_g, p, q (structs lo, hi, sgn, idx).

    p is the first bucket in value order whose running count reaches (n + 1) div 2. From p outwards, nearest first and
    ties to the right, the running count reaches the same rank at q. If a bucket met on the way on q's other side holds
    all of q's reflection about p, its largest distance is larger and it takes q's place.
    """
    by = keys(sketch)
    group = Window.partitionBy(*(by or [F.lit(0)]))
    g = F.col("ln_g")
    rows = sketch.withColumn("ln_g", ln_g if isinstance(ln_g, Column) else F.lit(ln_g))
    rows = rows.withColumn("b", F.struct(bucket_low(F.col("sgn"), F.col("idx"), F.col("far"), g).alias("lo"), bucket_high(F.col("sgn"), F.col("idx"), g).alias("hi"), "sgn", "idx"))
    place = F.struct("sgn", F.col("sgn") * F.col("idx"))
    rows = rows.withColumn("upto", F.sum("cnt").over(group.orderBy("sgn", F.col("sgn") * F.col("idx")).rowsBetween(Window.unboundedPreceding, 0)))
    rows = rows.withColumn("n", F.sum("cnt").over(group)).withColumn("need", F.floor((F.col("n") + 1) / 2).cast("long"))
    reached = lambda upto: (F.col(upto) >= F.col("need")) & (F.col(upto) - F.col("cnt") < F.col("need"))
    rows = rows.withColumn("p", F.max(F.when(reached("upto"), F.struct(*[F.col(f"b.{x}").alias(x) for x in ("lo", "hi", "sgn", "idx")], place.alias("place")))).over(group))
    side = F.when(place == F.col("p.place"), 0).when(place > F.col("p.place"), 1).otherwise(2)
    rows = rows.withColumn("side", side).withColumn("gap", F.when(F.col("side") == 0, F.lit(-1.0)).when(F.col("side") == 1, F.col("b.lo") - F.col("p.hi")).otherwise(F.col("p.lo") - F.col("b.hi")))
    rows = rows.withColumn("near", F.sum("cnt").over(group.orderBy("gap", "side").rowsBetween(Window.unboundedPreceding, 0)))
    rows = rows.withColumn("q", F.max(F.when(reached("near"), F.struct(F.col("side").alias("side"), F.col("b").alias("b")))).over(group))
    p, q = F.col("p"), F.col("q.b")
    seen = (F.col("near") - F.col("cnt") < F.col("need")) & (F.col("side") != 0) & (F.col("q.side") != 0) & (F.col("side") != F.col("q.side"))
    holds = (F.col("b.lo") <= p["lo"] + p["hi"] - q["hi"]) & (F.col("b.hi") >= p["lo"] + p["hi"] - q["lo"])
    folded = F.max((F.col("far") != F.col("idx")).cast("int"))
    found = rows.groupBy(*by).agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("buckets"), folded.alias("collapsed"), F.max("ln_g").alias("ln_g"), F.max("p").alias("p"), F.max("q.b").alias("q0"), F.max(F.when(seen & holds, F.col("b"))).alias("m"))
    if not by:  # a sketch without rows has no answer rather than an empty one
        found = found.filter("n IS NOT NULL")
    return found.withColumn("q", F.coalesce("m", "q0")).drop("q0", "m").withColumn("collapsed", F.col("collapsed") == 1)


def estimate(located: DataFrame) -> DataFrame:
    """k0.. and RESULT, with ln_g, p and q still there for a second scan."""
    lo, hi = F.col("mad_lo"), F.col("mad_hi")
    out = located.withColumn("mad_lo", bracket_low(F.col("p"), F.col("q"))).withColumn("mad_hi", bracket_high(F.col("p"), F.col("q")))
    return out.withColumns({"mad": mad_estimate(lo, hi), "bound": mad_bound(lo, hi, alpha_from(F.col("ln_g"))), "p_sgn": F.col("p.sgn"), "p_idx": F.col("p.idx"), "q_sgn": F.col("q.sgn"), "q_idx": F.col("q.idx")})


def finish(sketch: DataFrame, ln_g: Number) -> DataFrame:
    return estimate(locate(sketch, ln_g))


def named(df: DataFrame, by: Sequence[str]) -> DataFrame:
    """Keys k0.. under their own names again."""
    return df.select(*[F.col(f"k{i}").alias(k) if f"k{i}" in df.columns else F.col(k) for i, k in enumerate(by)], *[c for c in df.columns if c not in keys(df) and c not in by])


def mad_from_sketch(sketch: DataFrame, alpha: float, by: Sequence[str] = ()) -> DataFrame:
    found = finish(sketch, ln_gamma_of(alpha))
    return named(found.select(*keys(sketch), *RESULT), by)


def mad_one_scan(df: DataFrame, col: str | Column, alpha: float, by: Sequence[str] = (), max_buckets: int | None = None, nonfinite: str = "drop") -> DataFrame:
    """Per group: n, mad, its error bound, the bracket mad_lo..mad_hi that holds the exact value, and the buckets used.

    Null and non-finite values are left out; a group without values is absent, a table without values gives no row. A
    null key is a group. The exact value meant is the lower median of deviations from the lower median.
    """
    return mad_from_sketch(build_sketch(df, col, alpha, by, max_buckets, nonfinite), alpha, by)


def median_bucket(sketch: DataFrame, alpha: float) -> DataFrame:
    return locate(sketch, ln_gamma_of(alpha)).select(*keys(sketch), "n", F.col("p.sgn").alias("p_sgn"), F.col("p.idx").alias("p_idx"), F.col("p.lo").alias("p_lo"), F.col("p.hi").alias("p_hi"))


def mad_rollup(df: DataFrame, col: str, alpha: float, by: Sequence[str], kind: str = "rollup", sets: Sequence[Sequence[str]] = ()) -> DataFrame:
    """One-scan deviation over rollup, cube or given grouping sets; counts are made once, at the finest grain.

    The keys that a set leaves out are null and have their bit in level, as grouping_id gives it.
    """
    sketch = build_sketch(df, col, alpha, by).withColumnsRenamed({f"k{i}": f"x{i}" for i in range(len(by))})
    names = [f"x{i}" for i in range(len(by))]
    spread = _spread(sketch, names, kind, [[by.index(k) for k in s] for s in sets])
    counted = spread.groupBy(*[f"k{i}" for i in range(len(by) + 1)], "sgn", "idx").agg(F.sum("cnt").alias("cnt")).withColumn("far", F.col("idx"))
    found = finish(counted, ln_gamma_of(alpha))
    return found.select(*[F.col(f"k{i}").alias(k) for i, k in enumerate(by)], F.col(f"k{len(by)}").alias("level"), *RESULT)


def _spread(sketch: DataFrame, names: list[str], kind: str, sets: list[list[int]]) -> DataFrame:
    """Each bucket row once per grouping set, with left-out keys null: an expand of sketch rows, not of data."""
    n = len(names)
    if kind == "rollup":
        sets = [list(range(i)) for i in range(n + 1)]
    elif kind == "cube":
        sets = [[i for i in range(n) if m >> i & 1] for m in range(1 << n)]
    one = lambda s: F.struct(*[(F.col(x) if i in s else F.lit(None).cast(sketch.schema[x].dataType)).alias(f"k{i}") for i, x in enumerate(names)], F.lit(sum(1 << (n - 1 - i) for i in range(n) if i not in s)).alias(f"k{n}"))
    return sketch.select(F.explode(F.array(*[one(s) for s in sets])).alias("k"), "sgn", "idx", "cnt").select("k.*", "sgn", "idx", "cnt")
