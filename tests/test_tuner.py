"""Tuners against dense grids, known values and their guarantees."""

import math

import pytest

from layered_amq.functions import metrics as M
from layered_amq.plans import tuner as T

BLOOM = M.BASES["bloom"]


@pytest.mark.parametrize("r", [0.1, 0.5, 1.0, 3.0])
def test_size_falls_then_rises(r):
    sizes = [M.bits_equal_bound(i / 1000, r, BLOOM) for i in range(1, 999)]
    turns = sum((b > a) != (c > b) for a, b, c in zip(sizes, sizes[1:], sizes[2:], strict=False))
    assert turns <= 1
    best = min(range(1, 999), key=lambda i: M.bits_equal_bound(i / 1000, r, BLOOM)) / 1000
    assert T.size_minimum(BLOOM, r) == pytest.approx(best, abs=0.002)


@pytest.mark.parametrize("method", ["bisect", "gradient"])
@pytest.mark.parametrize(("r", "budget"), [(0.5, 10.0), (2.0, 8.0), (5.0, 12.0)])
def test_rate_for_budget_uses_all_of_it(method, r, budget):
    a = T.rate_for_budget(BLOOM, r, budget, method)
    assert M.bits_equal_bound(a, r, BLOOM) == pytest.approx(budget, abs=1e-5)


def test_small_budget_is_an_error():
    with pytest.raises(T.InfeasibleBudget):
        T.rate_for_budget(BLOOM, 50.0, 2.0)
    with pytest.raises(ValueError):
        T.Constraint()


def test_published_tuning_point():
    """10 bits, Zipf 1, a million positives, 100 million negatives, half of them known."""
    points = T.zipf_points(100_000_000, 1.0)
    plan = T.tune(points, 1_000_000, T.Constraint(bits_per_key=10.0), eps=1e-5)
    assert plan.efpr == pytest.approx(0.00172, rel=0.03)
    assert plan.n_layers in (5, 7, 9)
    assert plan.bits <= 10.0 + 1e-9


def test_sweep_is_within_tolerance_of_all_sizes():
    points = T.zipf_points(100_000, 0.9, steps=300)
    c = T.Constraint(bits_per_key=9.0)
    for eps in (1e-2, 1e-3):
        got = T.tune(points, 5_000, c, eps=eps)
        best = min(M.efpr_limit(T.rate_for_budget(BLOOM, m / 5_000, 9.0), psi) for m, psi in points if _fits(m / 5_000, 9.0))
        assert got.efpr <= best + eps


def _fits(r, budget):
    return M.bits_equal_bound(T.size_minimum(BLOOM, r), r, BLOOM) <= budget


def test_polish_never_loses():
    c = T.Constraint(bits_per_key=10.0)
    rates = T.inner_equal(BLOOM, 1.0, 0.6, c, 1e-4)
    better = T.polish(rates, 1.0, 0.6, BLOOM, c)
    assert M.efpr(better, 0.6) <= M.efpr(rates, 0.6) + 1e-12
    assert M.bits_total(better, 1.0, BLOOM) <= 10.0 + 1e-9


@pytest.mark.parametrize(("r", "psi"), [(0.5, 0.3), (1.0, 0.8), (2.0, 0.6)])
def test_discrete_search_matches_all_three_layer_stacks(r, psi):
    b, budget = M.BASES["cuckoo"], 12.0
    got = T.inner_discrete(b, r, psi, T.Constraint(bits_per_key=budget), 1e-6)
    best = math.inf
    for k1 in range(1, 13):
        for rates in [[2.0**-k1], *([2.0**-k1, 2.0**-k2, 2.0**-k3] for k2 in range(1, 13) for k3 in range(1, 13))]:
            if M.bits_total(rates, r, b) <= budget:
                best = min(best, M.efpr(rates, psi))
    assert M.efpr(got, psi) <= best + 1e-6
    assert M.bits_total(got, r, b) <= budget + 1e-9


def test_benefit_test_agrees_with_the_saving():
    for r in (0.1, 0.5, 1.0):
        for psi in (0.1, 0.3, 0.6, 0.9):
            for target in (0.05, 0.01):
                if T.beats_flat(r, psi, target, BLOOM):
                    assert T.space_saving(r, psi, target, BLOOM, exact=True) > 0
    assert T.beats_flat(0.5, 0.26, 0.05, BLOOM)
    assert not T.beats_flat(0.5, 0.24, 0.05, BLOOM)


def test_saving_grows_to_its_plateau():
    saved = [T.space_saving(0.1, p, 0.01, BLOOM) for p in (0.0, 0.5, 0.9, 0.99, 0.999)]
    assert saved == sorted(saved)
    assert 6.5 < saved[-1] < 8


def test_extra_caps():
    c = T.Constraint(bits_per_key=10.0, max_efpb=1e-6)
    with pytest.raises(T.InfeasibleBudget):
        T.inner_equal(BLOOM, 1.0, 0.5, c, 1e-4)


def test_dual_target():
    plan = T.tune(T.zipf_points(100_000, 1.0, steps=300), 5_000, T.Constraint(max_efpr=0.005))
    assert plan.efpr <= 0.005 + 1e-4
    assert plan.bits < BLOOM.bits(0.005)


def test_all_sizes_at_once_are_as_one_by_one():
    import numpy as np

    r = np.array([0.01, 0.2, 1.0, 3.0, 8.0, 60.0])
    for budget in (4.0, 6.0, 10.0, 14.0):
        got = T.rates_for_budget(BLOOM, r, budget)
        for x, a in zip(r, got, strict=True):
            if _fits(x, budget):
                assert a == pytest.approx(T.rate_for_budget(BLOOM, x, budget), rel=1e-6)
            else:
                assert math.isnan(a)


def test_cut_stacks_are_within_eps_of_endless_ones():
    for a in (0.001, 0.02, 0.2):
        for r, psi in ((0.1, 0.2), (2.0, 0.9)):
            for eps in (1e-2, 1e-4):
                t = T.truncate(a, r, psi, eps, BLOOM)

                def off(n, a=a, r=r, psi=psi):
                    here, far = ([M.efpr(x, psi), M.bits_total(x, r, BLOOM), M.efpb(x), *M.probe_cost(x)] for x in ((a,) * n, (a,) * 101))
                    return max(abs(x - y) for x, y in zip(here, far, strict=True))

                assert off(t) <= eps + 1e-9 and (t == 1 or off(t - 2) > eps - 1e-9)


def test_rates_on_a_grid():
    c = T.Constraint(bits_per_key=10.0)
    points = T.zipf_points(1_000_000, 1.0, steps=60)
    got = T.tune(points, 10_000, c, eps=1e-3, grid=0.5)
    assert got.bits <= 10.0 + 1e-9 and all(abs(math.log2(a) * 2 - round(math.log2(a) * 2)) < 1e-9 for a in got.rates)
    assert got.efpr <= T.tune(points, 10_000, c, eps=1e-4).efpr * 1.25
