"""Two scans: decide from the first whether a finer second scan is needed and can help, and prune it to three zones."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import bucket_high, bucket_index, bucket_low, bucket_sign, clamp_to_zones, ln_gamma_of, refinement_beta, refinement_zones
from ..functions.kernel import alpha_of, ln_gamma
from ..sources.shared import shared_folder, written
from ..sources.tables import normalise
from .exact import exact_small_groups
from .scan import RESULT, finish, named
from .sketch import bucket_counts, collapse, keys, merge_sketches, nested

OUT = [*RESULT, "branch", "scans", "beta", "alpha2", "guaranteed"]
#: Below this accuracy indices and edges lose digits of a double.
FINEST = 1e-10
#: Groups up to which the plan of the second scan is broadcast: some 100 bytes each.
MOST_BROADCAST = 200_000
ZONES = ("a0", "a1", "m0", "m1", "b0", "b1")


def plan_refinement(scan1: DataFrame, eps: float, beta_policy: str = "refine") -> DataFrame:
    """Adds branch, beta, alpha2 and zone edges to the rows of a first scan at accuracy eps.

    a: the bound is within eps. c: p and q coincide or lie so close that no finer grid helps. b: scan again at beta eps.
    """
    near = (F.col("p_sgn") * F.col("q_sgn") > 0) & (F.col("p_idx") != F.col("q_idx"))
    beta = F.when(near, refinement_beta(F.col("p_idx"), F.col("q_idx"), F.col("ln_g"), beta_policy))
    done = F.col("bound") <= eps * (1 + 1e-12)
    can = (F.col("beta") > 0) & (F.col("beta") < 1) & (F.col("beta") * eps > FINEST)
    branch = F.when(done, "a").when(F.coalesce(can, F.lit(False)), "b").otherwise("c")
    return scan1.withColumn("beta", beta).withColumn("branch", branch).withColumn("alpha2", F.when(F.col("branch") == "b", F.col("beta") * eps)).withColumns(refinement_zones(F.col("p"), F.col("q")))


def _settled(plan: DataFrame, eps: float, fallback: str) -> DataFrame:
    """Final rows of branches a and c."""
    rows = plan.filter("branch <> 'b'").withColumn("scans", F.lit(1))
    zero = (F.col("branch") == "c") & (F.lit(fallback == "zero") | (F.col("bound") >= 1))
    rows = rows.withColumns({"mad": F.when(zero, F.lit(0.0)).otherwise(F.col("mad")), "bound": F.when(zero, F.lit(1.0)).otherwise(F.col("bound"))})
    return rows.withColumn("guaranteed", F.col("bound") <= eps * (1 + 1e-9))


def mad_two_scan(
    df: DataFrame, col: str | Column, eps: float, by: Sequence[str] = (), max_buckets: int | None = None, prune: bool = True, prune_mode: str = "clamp", beta_policy: str = "refine", fallback: str = "zero", speculative: int = 1, nonfinite: str = "drop",
) -> DataFrame:
    """Per group: the deviation within eps (branches a and b), or (0, bound 1) where values are too concentrated (c).

    The first scan runs when this is called and its plan, one row per group, is written to the shared folder; the second
    scan reads the data once more, for groups of branch b only, and not at all if there is none.
    prune_mode 'clamp' moves values outside the three zones to their edges; 'aligned' (no keys) widens the zones to
    bucket edges, lets the reader skip what lies outside and takes those counts from the first sketch.
    speculative=k counts in buckets k times as fine at first; groups for which they are fine enough need no second scan.
    max_buckets bounds each sketch per group and sign, and guaranteed tells whether the bound still holds eps.
    """
    if prune_mode not in ("clamp", "aligned") or beta_policy not in ("refine", "strict") or fallback not in ("zero", "scan1"):
        raise ValueError("prune_mode is clamp or aligned, beta_policy refine or strict, fallback zero or scan1")
    if prune_mode == "aligned" and by:
        raise ValueError("aligned zones are literals of the reader's filter and so need a call without keys")
    spark, values = df.sparkSession, normalise(df, col, by, nonfinite)
    folder = shared_folder(spark, "two_scan")
    ln1 = ln_gamma(eps)
    fine = written(bucket_counts(values, F.lit(ln1 / speculative)), folder, "sketch1")
    sketch1 = nested(fine, speculative) if speculative > 1 else fine
    if max_buckets:
        sketch1 = collapse(sketch1, max_buckets)
    plan = written(plan_refinement(finish(sketch1, F.lit(ln1)), eps, beta_policy), folder, "plan")
    settled = named(_settled(plan, eps, fallback).select(*keys(plan), *OUT), by)
    again = plan.filter("branch = 'b'")
    n_again = again.count()
    if not n_again:
        return settled
    parts = [settled]
    if speculative > 1:
        enough = F.col("alpha2") >= alpha_of(ln1 / speculative)
        quick = again.filter(enough)
        found = finish(_of_groups(fine, quick.select(*keys(plan)), n_again), F.lit(ln1 / speculative))
        parts.append(named(_second(found, quick, eps, 1), by))
        again = again.filter(~enough)
        n_again = again.count()
    if n_again:
        parts.append(named(_second(_scan_again(values, again, sketch1, max_buckets, prune, prune_mode, n_again), again, eps, 2), by))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _of_groups(rows: DataFrame, groups: DataFrame, n_groups: int) -> DataFrame:
    by = keys(groups)
    if not by:
        return rows
    side = (F.broadcast(groups) if n_groups <= MOST_BROADCAST else groups).alias("g")
    on = " AND ".join(f"r.{k} <=> g.{k}" for k in by)
    return rows.alias("r").join(side, F.expr(on)).select(*[f"r.{c}" for c in rows.columns], *[f"g.{c}" for c in groups.columns if c not in by])


def _scan_again(values: DataFrame, again: DataFrame, sketch1: DataFrame, max_buckets: int | None, prune: bool, prune_mode: str, n_again: int) -> DataFrame:
    """Rows of a scan at each group's own accuracy."""
    by = keys(values)
    if not by:  # one row: its numbers become literals that fold and reach the reader
        r = again.select("alpha2", "ln_g", *ZONES).first()
        edges, ln2 = [r[z] for z in ZONES], F.lit(ln_gamma(r["alpha2"]))
        if prune and prune_mode == "aligned":
            sketch2 = _aligned(values, sketch1, edges, r["ln_g"], ln2)
        else:
            zones = {z: F.lit(e) for z, e in zip(ZONES, edges, strict=True)}
            sketch2 = bucket_counts(values.select(clamp_to_zones(F.col("v"), zones).alias("v")) if prune else values, ln2)
        return finish(collapse(sketch2, max_buckets) if max_buckets else sketch2, ln2)
    own = again.select(*by, ln_gamma_of(F.col("alpha2")).alias("g2"), *ZONES)
    rows = _of_groups(values, own, n_again)
    v = clamp_to_zones(F.col("v"), {z: F.col(z) for z in ZONES}) if prune else F.col("v")
    sketch2 = bucket_counts(rows.select(*by, v.alias("v"), "g2"), F.col("g2"))
    if max_buckets:
        sketch2 = collapse(sketch2, max_buckets)
    return finish(_of_groups(sketch2, own.select(*by, "g2"), n_again), F.col("g2"))


def merged_zones(edges: Sequence[float]) -> list[tuple[float, float]]:
    """The zones with overlapping ones united, ascending."""
    out: list[tuple[float, float]] = []
    for low, high in sorted(zip(edges[::2], edges[1::2], strict=True)):
        if out and low <= out[-1][1]:
            out[-1] = (out[-1][0], max(high, out[-1][1]))
        else:
            out.append((low, high))
    return out


def _aligned(values: DataFrame, sketch1: DataFrame, edges: list[float], ln1: float, ln2: Column) -> DataFrame:
    """Counts zones widened to edges of first-scan buckets; what lies outside enters as counts at zone edges.

    An edge is moved outwards only where it cuts a bucket that has values, so the first sketch knows exactly how many
    values lie in each gap, and the filter on the zones reaches the reader.
    """
    g = F.lit(ln1)
    buckets = sketch1.select("cnt", bucket_low(F.col("sgn"), F.col("idx"), F.col("far"), g).alias("lo"), bucket_high(F.col("sgn"), F.col("idx"), g).alias("hi"))
    zones = merged_zones(edges)
    cut = buckets.agg(*[F.min(F.when((F.col("lo") < a) & (F.col("hi") > a), F.col("lo"))).alias(f"l{i}") for i, (a, _) in enumerate(zones)], *[F.max(F.when((F.col("lo") < b) & (F.col("hi") > b), F.col("hi"))).alias(f"h{i}") for i, (_, b) in enumerate(zones)]).first()
    zones = merged_zones([x for i, (a, b) in enumerate(zones) for x in (a if cut[f"l{i}"] is None else cut[f"l{i}"], b if cut[f"h{i}"] is None else cut[f"h{i}"])])
    inside = F.lit(False)
    for a, b in zones:
        inside = inside | ((F.col("v") >= a) & (F.col("v") <= b))
    middle = (F.col("lo") + F.col("hi")) / 2
    held = F.lit(False)
    for a, b in zones:
        held = held | ((middle >= a) & (middle <= b))
    points = [x for z in zones for x in z]
    near = F.lit(points[0])
    for x in points[1:]:
        near = F.when(F.abs(middle - x) < F.abs(middle - near), F.lit(x)).otherwise(near)
    outside = buckets.filter(~held).select(near.alias("v"), "cnt").groupBy("v").agg(F.sum("cnt").alias("cnt"))
    sketch2 = bucket_counts(values.filter(inside), ln2)
    extra = outside.select(bucket_sign(F.col("v")).alias("sgn"), bucket_index(F.col("v"), ln2).alias("idx"), "cnt").withColumn("far", F.col("idx"))
    return merge_sketches(sketch2, extra)


def _second(found: DataFrame, plan: DataFrame, eps: float, scans: int) -> DataFrame:
    """Rows of a second scan with what the plan knew."""
    by = keys(plan)
    rest = plan.select(*by, "branch", "beta", "alpha2")
    if by:
        on = " AND ".join(f"f.{k} <=> r.{k}" for k in by)
        rows = found.alias("f").join(rest.alias("r"), F.expr(on)).select("f.*", "r.branch", "r.beta", "r.alpha2")
    else:
        rows = found.crossJoin(F.broadcast(rest))
    return rows.withColumn("scans", F.lit(scans)).withColumn("guaranteed", F.col("bound") <= eps * (1 + 1e-9)).select(*by, *OUT)


def mad_mixed(df: DataFrame, col: str, eps: float, by: Sequence[str], small: int = 1_000) -> DataFrame:
    """Keys, n, mad, bound, branch: exact (bound 0, branch 'x') for groups of at most small values, two scans for others."""
    exact = exact_small_groups(df, col, by, small).select(*by, "n", "mad", F.lit(0.0).alias("bound"), F.lit("x").alias("branch"))
    held = exact.select(*[F.col(k).alias(f"h_{k}") for k in by])
    rest = df.join(held, F.expr(" AND ".join(f"{k} <=> h_{k}" for k in by)), "left_anti")
    return mad_two_scan(rest, col, eps, by).select(*by, "n", "mad", "bound", "branch").unionByName(exact)
