"""The arithmetic on lists: worked example, guarantees on many shapes of data, and what once went wrong."""

import math
import random

import pytest

from robust_spread.functions import kernel as K

EXAMPLE = [1, 3, 3, 5, 5, 6, 9, 9, 10]


def shapes(seed):
    rng = random.Random(seed)
    n = rng.randint(1, 60)
    yield [rng.gauss(10, 3) for _ in range(n)]
    yield [1 / (1 - rng.random()) for _ in range(n)]
    yield [rng.gauss(0, 5) for _ in range(n)]
    yield [rng.randint(-4, 4) for _ in range(n)]
    yield [rng.gauss(1000, 1) for _ in range(n)]
    yield [x for i in range(n) for x in (50 - i, 50 + i)]
    yield [7.25] * n
    yield [rng.choice((3.0, 11.0)) for _ in range(n)]
    yield [-abs(rng.gauss(30, 20)) - 0.1 for _ in range(n)]


def test_worked_example():
    s = K.sketch(EXAMPLE, 0.01)
    assert {k[1]: v for k, v in s.items()} == {0: 1, 55: 2, 81: 2, 90: 1, 110: 2, 116: 1}
    mad, bound, p, q = K.one_scan(EXAMPLE, 0.01)
    assert (p[1], q[1]) == (81, 55) and abs(mad - 2.025662) < 1e-6 and abs(bound - 0.039323) < 1e-6
    assert abs(K.beta(81, 55, K.ln_gamma(0.01)) - 0.137862) < 1e-6
    g = K.ln_gamma(0.01)
    z = K.zones(K.bounds(1, 81, g), K.bounds(1, 55, g))
    a2 = 0.01 * K.beta(81, 55, g)
    assert {k[1]: v for k, v in K.sketch([K.clamp(v, z) for v in EXAMPLE], a2).items()} == {380: 1, 399: 2, 584: 2, 701: 1, 715: 3}
    mad, bound, branch = K.two_scan(EXAMPLE, 0.01)
    assert branch == "b" and abs(mad - 1.996544) < 1e-6 and abs(bound - 0.005522) < 1e-6
    assert K.two_scan(EXAMPLE, 0.01, prune=False)[:2] == pytest.approx((mad, bound))


def test_stop_rule_reaches_half_rounded_up():
    mad, bound, _, _ = K.one_scan([1, 4, 5, 100, 1000], 0.01)
    assert abs(mad - 4.012336) < 1e-6 and abs(bound - 0.014934) < 1e-6


def test_special_sets():
    assert K.two_scan([2] * 10, 0.01) == (0.0, 1.0, "c")
    assert K.two_scan([0] * 10, 0.01) == (0.0, 0.01, "a")
    assert K.two_scan([7], 0.01) == (0.0, 1.0, "c")
    assert K.exact([1, 100])[1] == 0
    a, b = K.one_scan(EXAMPLE, 0.01), K.one_scan([-x for x in EXAMPLE], 0.01)
    assert a[:2] == pytest.approx(b[:2])


def test_guarantees_hold_on_random_sets():
    seen = set()
    for seed in range(400):
        for values in shapes(seed):
            mad = K.exact(values)[1]
            for eps in (0.01, 0.05):
                est, bound, p, q = K.one_scan(values, eps)
                g = K.ln_gamma(eps)
                _, _, lo, hi = K.bracket(K.bounds(*p, g), K.bounds(*q, g), eps)
                assert lo * (1 - 1e-9) <= mad <= hi * (1 + 1e-9)
                assert abs(est - mad) <= bound * mad * (1 + 1e-9) + 1e-12
                assert (est, bound) == pytest.approx(K.cases(p, q, eps), rel=1e-6, abs=1e-9)
                for prune in (True, False):
                    est, bound, branch = K.two_scan(values, eps, prune)
                    seen.add(branch)
                    assert abs(est - mad) <= bound * mad * (1 + 1e-9) + 1e-12
                    assert branch == "c" or bound <= eps * (1 + 1e-9)
    assert seen == {"a", "b", "c"}


def test_clamping_moves_neither_median_nor_deviation():
    for seed in range(300):
        for values in shapes(seed):
            _, _, p, q = K.one_scan(values, 0.02)
            if p != q:
                g = K.ln_gamma(0.02)
                z = K.zones(K.bounds(*p, g), K.bounds(*q, g))
                assert K.exact([K.clamp(v, z) for v in values]) == pytest.approx(K.exact(values), abs=1e-9)


def test_gap_floor_grows_with_the_gap():
    g = K.ln_gamma(0.01)
    for p in (100, 300):
        right = [K.gap_floor(p, p + k, g) for k in range(1, 40)]
        left = [K.gap_floor(p, p - k, g) for k in range(1, 40)]
        assert right == sorted(right) and left == sorted(left)


def test_quantiles_and_twice_sketched_constant():
    s = K.sketch([2.0] * 5, 0.01)
    m = K.quantile(s, 0.5, 0.01)
    assert abs(abs(2 - m) - 0.00628) < 1e-4
    assert math.isclose(K.alpha_of(K.ln_gamma(0.003)), 0.003)
    with pytest.raises(ValueError):
        K.ln_gamma(1.5)
