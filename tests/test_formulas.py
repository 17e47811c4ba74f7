import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from nearpairs.functions.sweep import forward, index_exact, index_value, met_length
from nearpairs.functions.sweep import ON_ARRAYS as OPS
from nearpairs.plans.bounds import PairStats, PowerFit, SideStats, correct_radius, power_radius, uniform_radius

ends = st.tuples(st.floats(-50, 50), st.floats(0.5, 40))


def by_sum(rlo, rhi, slo, shi, q, steps=20_000):
    t = np.linspace(rlo, rhi, steps, endpoint=False) + (rhi - rlo) / steps / 2
    met = np.clip(np.minimum(t + q, shi) - np.maximum(t, slo), 0, None)
    return float(met.mean() * (rhi - rlo) / (shi - slo))


@settings(max_examples=60, deadline=None)
@given(ends, ends, st.floats(0.01, 80))
def test_met_length_is_the_integral(r, s, q):
    args = (r[0], r[0] + r[1], s[0], s[0] + s[1], q)
    assert float(met_length(*args, OPS)) == pytest.approx(by_sum(*args), abs=2e-2, rel=1e-3)


def test_index_is_continuous_at_its_breakpoints():
    r, s = (0.0, 10.0), (4.0, 9.0)
    for q in (4.0, 5.0, 6.0, 9.0, 10.0):
        low, high = (float(index_value(*r, *s, q + e, "table")) for e in (-1e-7, 1e-7))
        assert low == pytest.approx(high, abs=1e-5)


def test_index_is_symmetric():
    assert index_value(0.0, 3.0, 5.0, 9.0, 4.0, "table") == pytest.approx(float(index_value(5.0, 9.0, 0.0, 3.0, 4.0, "table")))


def test_wider_spread_is_the_better_axis():
    # Two tall nodes side by side: sweeping along y meets fewer pairs.
    x = float(index_value(0.0, 1.0, 0.5, 1.5, 2.0, "probability"))
    y = float(index_value(0.0, 10.0, 0.0, 10.0, 2.0, "probability"))
    assert x == pytest.approx(1.0) and y == pytest.approx(0.36)
    assert float(index_value(0.0, 1.0, 0.5, 1.5, 2.0, "table")) < float(index_value(0.0, 10.0, 0.0, 10.0, 2.0, "table"))


def test_index_without_length():
    assert float(met_length(0.0, 10.0, 5.0, 5.0, 2.0, OPS)) == pytest.approx(2.0)
    assert np.isfinite(index_value(3.0, 3.0, 3.0, 3.0, 1.0))


def test_exact_index_counts_pairs():
    r, s = np.array([[0, 1], [5, 6]]), np.array([[2, 3], [20, 21]])
    assert index_exact(r, s, 2.0) == 2


@pytest.mark.parametrize("r, s, ahead", [((0, 10), (1, 20), True), ((0, 10), (7, 9), False), ((0, 2), (5, 6), False), ((0, 3), (0, 3), False)])
def test_direction(r, s, ahead):
    assert forward(*r, *s) is ahead


def stats(n=100, area=100 * math.pi):
    side = SideStats(n, 0.0, 0.0, area, 1.0)
    return PairStats(side, side)


def test_uniform_estimate_and_corrections():
    rho = stats().density()
    assert rho == pytest.approx(0.01) and uniform_radius(stats(), 100) == pytest.approx(1.0)
    assert correct_radius(100, 25, 0.6, rho, "arith") == pytest.approx(1.05357, abs=1e-5)
    assert correct_radius(100, 25, 0.6, rho, "geom") == pytest.approx(1.2)
    assert correct_radius(100, 25, 0.6, rho, "min") < correct_radius(100, 25, 0.6, rho, "max")
    assert correct_radius(100, 0, 0.0, rho, "geom") == pytest.approx(1.0)
    assert correct_radius(100, 100, 0.7, rho, "geom") == pytest.approx(0.7)


def test_estimate_of_separate_boxes_adds_the_gap():
    far = PairStats(SideStats(10, 0, 0, 1, 1), SideStats(10, 4, 5, 6, 7))
    assert uniform_radius(far, 1) > far.gap() == pytest.approx(5.0)


def test_power_estimate_at_published_constants():
    fit = PowerFit(3.85894e11, 1.812235, 5_766_370)
    assert [round(power_radius(fit, k), 1) for k in (10, 100, 1_000, 10_000)] == [8.3, 29.6, 105.4, 375.5]
    assert power_radius(fit, 10, "disc") < power_radius(fit, 10)
