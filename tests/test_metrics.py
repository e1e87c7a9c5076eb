"""Formulas: worked example, closed forms, bounds, limits, simulation."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from layered_amq.functions import metrics as M

BLOOM = M.BASES["bloom"]


def test_worked_example():
    """Three layers of rate .01 with as many frequent negatives as positives: 2 % more space, 100 times fewer errors on them."""
    rates = [0.01] * 3
    assert M.bits_total(rates, 1.0, BLOOM) / BLOOM.bits(0.01) == pytest.approx(1.02)
    assert M.err_frequent(rates) == pytest.approx(0.01 / 100)


@given(st.floats(0.001, 0.4), st.sampled_from([1, 3, 5, 7, 9]), st.floats(0, 1), st.floats(0.01, 5))
@settings(max_examples=200, deadline=None)
def test_equal_rates_match_closed_forms_and_bounds(a, t, psi, r):
    rates = [a] * t
    assert M.efpr(rates, psi) == pytest.approx(M.efpr_equal(a, t, psi))
    assert M.bits_total(rates, r, BLOOM) <= M.bits_equal_bound(a, r, BLOOM) * (1 + 1e-9)
    for exact, bound in zip(M.probe_cost(rates), M.probe_cost_bounds(a), strict=True):
        assert exact <= bound + 1e-9
    assert M.build_cost(rates, 1000, 500) <= M.build_cost_bound(a, 1000, 500) + 1e-6
    assert M.efpb(rates) <= a + 1e-12


def test_limits():
    for a in (0.01, 0.1):
        rates = [a] * 51
        assert M.efpr(rates, 0.3) == pytest.approx(M.efpr_limit(a, 0.3))
        assert M.bits_total(rates, 0.7, BLOOM) == pytest.approx(M.bits_equal_bound(a, 0.7, BLOOM))
        assert M.probe_cost(rates)[1] == pytest.approx((1 + a) / (1 - a))
        assert M.efpb(rates) == pytest.approx(a / (1 + a))
        assert M.efpb_printed_limit(a) > M.efpb(rates)


def test_shift_is_linear():
    rates = [0.05, 0.1, 0.02]
    e = [M.efpr(rates, p) for p in (0.2, 0.5, 0.8)]
    assert e[1] - e[0] == pytest.approx(e[2] - e[1])
    assert M.efpr_shift(rates, 0.2, 0.8) == pytest.approx(e[2] - e[0])


def test_size_tail_falls_with_the_set():
    small, large = (M.size_tail_bound(n, 0.01, 0.01, 0.01, 1.0, BLOOM) for n in (10**3, 10**6))
    assert large == pytest.approx(small / 1000)
    assert large == pytest.approx(1.96e-4, rel=0.01)


def test_even_layers_are_refused():
    with pytest.raises(ValueError):
        M.check_layers(4)


def test_simulation_of_a_stack():
    """Independent layers of given rates reproduce errors and work."""
    rng = np.random.default_rng(5)
    rates = [0.1, 0.2, 0.15]
    n = 200_000
    passes = [rng.random(n) < a for a in rates]
    infrequent = ~passes[0]
    accepted = np.where(infrequent, False, np.where(~passes[1], True, passes[2]))
    expected = M.err_infrequent(rates)
    assert abs(accepted.mean() - expected) < 5 * math.sqrt(expected * (1 - expected) / n)
    probed = 1 + passes[0] + (passes[0] & passes[1])
    assert abs(probed.mean() - M.probe_cost(rates)[2]) < 0.01


def test_base_sizes_invert():
    for b in M.BASES.values():
        assert b.rate(b.bits(0.01)) == pytest.approx(0.01)
    assert M.snap_rate(0.01) == 2**-7
    assert BLOOM.rate(10) == pytest.approx(0.00819, abs=1e-5)
