"""The method on arrays: for Arrow functions that finish small sketches, and as an independent check of the DataFrame form."""

from __future__ import annotations

import math

import numpy as np


def ln_gamma(alpha: float) -> float:
    if not 0 < alpha < 1:
        raise ValueError("an accuracy lies between 0 and 1")
    return math.log1p(alpha) - math.log1p(-alpha)


def alpha_of(ln_g: float) -> float:
    return math.tanh(ln_g / 2)


def sketch(values, alpha: float) -> dict[tuple[int, int], int]:
    out: dict[tuple[int, int], int] = {}
    ln_g = ln_gamma(alpha)
    for v in values:
        key = (0, 0) if v == 0 else ((1 if v > 0 else -1), math.ceil(math.log(abs(v)) / ln_g))
        out[key] = out.get(key, 0) + 1
    return out


def bounds(sgn: int, idx: int, ln_g: float, far: int | None = None) -> tuple[float, float]:
    far = idx if far is None else far
    if sgn == 0:
        return 0.0, 0.0
    if sgn > 0:
        return math.exp((far - 1) * ln_g), math.exp(idx * ln_g)
    return -math.exp(far * ln_g), -math.exp((idx - 1) * ln_g)


def locate(sgn, idx, cnt, ln_g: float, far=None) -> tuple[int, int]:
    """Places of p and q in the arrays: the median's bucket, and the bucket that brackets the deviation."""
    sgn, idx, cnt = (np.asarray(x, np.int64) for x in (sgn, idx, cnt))
    far = idx if far is None else np.asarray(far, np.int64)
    low = np.where(sgn > 0, np.exp((far - 1) * ln_g), np.where(sgn < 0, -np.exp(far * ln_g), 0.0))
    high = np.where(sgn > 0, np.exp(idx * ln_g), np.where(sgn < 0, -np.exp((idx - 1) * ln_g), 0.0))
    order = np.lexsort((sgn * idx, sgn))
    need = (int(cnt.sum()) + 1) // 2
    at = int(np.argmax(np.cumsum(cnt[order]) >= need))
    p = int(order[at])
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    side = np.where(place == at, 0, np.where(place > at, 1, 2))
    gap = np.where(side == 0, -1.0, np.where(side == 1, low - high[p], low[p] - high))
    near = np.lexsort((side, gap))
    stop = int(np.argmax(np.cumsum(cnt[near]) >= need))
    q = int(near[stop])
    if q != p:
        visited = np.zeros(len(order), bool)
        visited[near[: stop + 1]] = True
        mirror = visited & (side != side[q]) & (side != 0) & (low <= low[p] + high[p] - high[q]) & (high >= low[p] + high[p] - low[q])
        if mirror.any():
            q = int(np.argmax(mirror))
    return p, q


def bracket(p: tuple[float, float], q: tuple[float, float], alpha: float) -> tuple[float, float, float, float]:
    """(mad, bound, lo, hi) from the bounds of p and q: the harmonic mean of the bracket's ends."""
    lo, hi = max(p[0] - q[1], q[0] - p[1], 0.0), max(p[1] - q[0], q[1] - p[0])
    if hi == 0:
        return 0.0, alpha, 0.0, 0.0
    if lo <= 0:
        return 0.0, 1.0, 0.0, hi
    return 2 * lo * hi / (lo + hi), (hi - lo) / (hi + lo), lo, hi


def cases(p: tuple[int, int], q: tuple[int, int], alpha: float) -> tuple[float, float]:
    """(mad, bound) by cases of sign, from indices alone; equals the bracket form for buckets that are not collapsed."""
    ln_g = ln_gamma(alpha)
    g = math.exp(ln_g)
    if p[0] == q[0] == 0:
        return 0.0, alpha
    if p == q:
        return 0.0, 1.0
    if p[0] * q[0] > 0:
        k = abs(p[1] - q[1])
        low, high = min(p[1], q[1]), max(p[1], q[1])
        mad = 2 * (g ** (high - 1) - g**low) * (g**high - g ** (low - 1)) / ((1 + 1 / g) * (g**high - g**low))
        return mad, alpha * (g**k + 1) / (g**k - 1)
    at = lambda s: 2 * g ** s[1] / (g + 1) if s[0] else 0.0
    return at(p) + at(q), alpha


def one_scan(values, alpha: float) -> tuple[float, float, tuple, tuple]:
    """(mad, bound, p, q) of a list of numbers."""
    s = sketch(values, alpha)
    keys, ln_g = list(s), ln_gamma(alpha)
    p, q = locate([k[0] for k in keys], [k[1] for k in keys], list(s.values()), ln_g)
    mad, bound, _, _ = bracket(bounds(*keys[p], ln_g), bounds(*keys[q], ln_g), alpha)
    return mad, bound, keys[p], keys[q]


def gap_floor(p_idx: int, q_idx: int, ln_g: float, strict: bool = False) -> float:
    """Least ratio of bucket edges that a finer scan will see between the median's and the deviation's bucket."""
    k = abs(p_idx - q_idx)
    g = lambda e: math.exp(e * ln_g)
    if p_idx < q_idx:
        right, under = g(k - 2) - g(-1) + g(-3), g(3) + g(2) - g(k + 1)
        if under <= 0 and not strict:
            return right
        left = 1 / under if under else math.inf
    else:
        right, left = g(-2) + g(-3) - g(-(k + 1)), 1 / (g(3) - g(1) + g(2 - k))
    return min(right, left)


def beta(p_idx: int, q_idx: int, ln_g: float, strict: bool = False) -> float:
    d = gap_floor(p_idx, q_idx, ln_g, strict)
    return (d - 1) / (d + 1) if d != -1 else math.inf


def zones(p: tuple[float, float], q: tuple[float, float]) -> list[tuple[float, float]]:
    """Left, median and right zone: where values decide the median and the deviation."""
    a, b = (2 * p[0] - q[1], 2 * p[1] - q[0]), (p[0] + q[0] - p[1], p[1] + q[1] - p[0])
    return [min(a, b), p, max(a, b)]


def clamp(v: float, z: list[tuple[float, float]]) -> float:
    (a0, a1), (m0, m1), (b0, b1) = z
    if v < a0:
        return a0
    if v > b1:
        return b1
    for low, high in ((a1, m0), (m1, b0)):
        if low < v < high:
            return low if v - low <= high - v else high
    return v


def two_scan(values, eps: float, prune: bool = True, strict: bool = False) -> tuple[float, float, str]:
    """(mad, bound, branch)."""
    values = list(values)
    mad, bound, p, q = one_scan(values, eps)
    if bound <= eps * (1 + 1e-12):
        return mad, bound, "a"
    b = beta(p[1], q[1], ln_gamma(eps), strict) if p != q else -1.0
    if not 0 < b < 1:
        return 0.0, 1.0, "c"
    ln_g = ln_gamma(eps)
    z = zones(bounds(*p, ln_g), bounds(*q, ln_g))
    mad, bound, _, _ = one_scan([clamp(v, z) for v in values] if prune else values, b * eps)
    return mad, bound, "b"


def lower_median(values):
    s = sorted(values)
    return s[(len(s) + 1) // 2 - 1]


def exact(values) -> tuple[float, float]:
    m = lower_median(values)
    return m, lower_median([abs(v - m) for v in values])


def quantile(s: dict[tuple[int, int], int], q: float, alpha: float) -> float:
    need, ln_g, run = max(1, math.ceil(q * sum(s.values()))), ln_gamma(alpha), 0
    for (sgn, idx), c in sorted(s.items(), key=lambda x: (x[0][0], x[0][0] * x[0][1])):
        run += c
        if run >= need:
            return sgn * 2 * math.exp(idx * ln_g) / (math.exp(ln_g) + 1) if sgn else 0.0
    raise ValueError("an empty sketch has no quantile")
