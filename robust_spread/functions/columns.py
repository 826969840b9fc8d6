"""The method's arithmetic as Column expressions, all inside generated code."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from .kernel import ln_gamma

Number = float | Column


def _col(x: Number) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


def ln_gamma_of(alpha: Number) -> Column:
    """ln((1 + alpha) / (1 - alpha)); a literal where alpha is one."""
    return F.log1p(alpha) - F.log1p(-alpha) if isinstance(alpha, Column) else F.lit(ln_gamma(alpha))


def alpha_from(ln_g: Column) -> Column:
    return F.tanh(ln_g / 2)


def bucket_sign(v: Column) -> Column:
    return F.signum(v).cast("int")


def bucket_index(v: Column, ln_g: Number) -> Column:
    return F.when(v != 0, F.ceil(F.ln(F.abs(v)) / _col(ln_g))).otherwise(F.lit(0)).cast("long")


def bucket_low(sgn: Column, idx: Column, far: Column, ln_g: Number) -> Column:
    """far differs from idx in a collapsed bucket only: it is the outermost index folded into it, towards lower values."""
    return F.when(sgn > 0, F.exp((far - 1) * _col(ln_g))).when(sgn < 0, -F.exp(far * _col(ln_g))).otherwise(F.lit(0.0))


def bucket_high(sgn: Column, idx: Column, ln_g: Number) -> Column:
    return F.when(sgn > 0, F.exp(idx * _col(ln_g))).when(sgn < 0, -F.exp((idx - 1) * _col(ln_g))).otherwise(F.lit(0.0))


def bracket_low(p: Column, q: Column) -> Column:
    return F.greatest(p["lo"] - q["hi"], q["lo"] - p["hi"], F.lit(0.0))


def bracket_high(p: Column, q: Column) -> Column:
    return F.greatest(p["hi"] - q["lo"], q["hi"] - p["lo"])


def mad_estimate(lo: Column, hi: Column) -> Column:
    return F.when(lo > 0, 2 * lo * hi / (lo + hi)).otherwise(F.lit(0.0))


def mad_bound(lo: Column, hi: Column, alpha: Column) -> Column:
    return F.when(hi == 0, alpha).when(lo > 0, (hi - lo) / (hi + lo)).otherwise(F.lit(1.0))


def refinement_beta(p_idx: Column, q_idx: Column, ln_g: Number, policy: str = "refine") -> Column:
    """How much finer a second scan must be; outside (0, 1) a second scan cannot help."""
    k, g = F.abs(p_idx - q_idx), _col(ln_g)
    e = lambda x: F.exp(x * g)
    under = e(F.lit(3.0)) + e(F.lit(2.0)) - e(k + 1)
    right = e(k - 2) - e(F.lit(-1.0)) + e(F.lit(-3.0))
    left = F.when(under != 0, 1 / F.nullif(under, F.lit(0.0))).otherwise(F.lit(math.inf))
    if policy == "refine":
        left = F.when(under <= 0, F.lit(math.inf)).otherwise(left)
    inner = F.least(e(F.lit(-2.0)) + e(F.lit(-3.0)) - e(-(k + 1)), 1 / (e(F.lit(3.0)) - e(F.lit(1.0)) + e(2 - k)))
    d = F.when(p_idx < q_idx, F.least(right, left)).otherwise(inner)
    return F.when(d == -1, F.lit(math.inf)).otherwise((d - 1) / F.nullif(d + 1, F.lit(0.0)))


def refinement_zones(p: Column, q: Column) -> dict[str, Column]:
    """Edges of the left, median and right zone: a0, a1, m0, m1, b0, b1."""
    x0, x1 = 2 * p["lo"] - q["hi"], 2 * p["hi"] - q["lo"]
    y0, y1 = p["lo"] + q["lo"] - p["hi"], p["hi"] + q["hi"] - p["lo"]
    first = x0 + x1 <= y0 + y1
    pick = lambda a, b: F.when(first, a).otherwise(b)
    return {"a0": pick(x0, y0), "a1": pick(x1, y1), "m0": p["lo"], "m1": p["hi"], "b0": pick(y0, x0), "b1": pick(y1, x1)}


def clamp_to_zones(v: Column, z: dict[str, Column] | Column) -> Column:
    """v, or where v is in no zone the nearest zone edge."""
    nearer = lambda a, b: F.when(v - a <= b - v, a).otherwise(b)
    a0, a1, m0, m1, b0, b1 = (z[k] for k in ("a0", "a1", "m0", "m1", "b0", "b1"))
    return F.when(v < a0, a0).when(v > b1, b1).when((v > a1) & (v < m0), nearer(a1, m0)).when((v > m1) & (v < b0), nearer(m1, b0)).otherwise(v)
