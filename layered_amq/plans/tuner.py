"""From a workload's shape and a budget to a plan: how many frequent negatives, layers and rates.

The sweep looks at sizes of the frequent set in the order of popularity only, and skips those
that can't be better by more than a tolerance. For each size an inner search finds the best
rates: one rate for all layers of an endless stack, cut to a finite one; or whole numbers of
fingerprint bits, a pair of layers at a time. All of it runs on the driver over a handful of
numbers; the only thing read from data is the collapsed share curve. Equal rates under a bit
budget are solved for all sizes at once, as arrays.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import metrics as M


class InfeasibleBudget(ValueError):
    """No stack meets the constraint."""


@dataclass(frozen=True)
class Constraint:
    """A bit budget or an error target, and optional caps on robustness and work."""

    bits_per_key: float | None = None
    max_efpr: float | None = None
    max_efpb: float | None = None
    max_checks: float | None = None

    def __post_init__(self):
        if (self.bits_per_key is None) == (self.max_efpr is None):
            raise ValueError("give either a bit budget or an error target")


@dataclass(frozen=True)
class Plan:
    rates: tuple[float, ...]
    n_freq: int
    psi: float
    base: str
    efpr: float
    bits: float

    @property
    def n_layers(self) -> int:
        return len(self.rates)


def breakpoints(curve: DataFrame, step: float) -> DataFrame:
    """(bucket, m, psi): the last rank of each step of psi; at most 1 / step + 1 rows, whatever the input."""
    return curve.groupBy(F.floor(F.col("psi") / step).alias("bucket")).agg(F.max("rank").alias("m"), F.max("psi").alias("psi"))


def size_minimum(base: M.Base, r: float) -> float:
    """The rate of the smallest endless stack; its size falls up to there and rises after."""
    lo, hi = 1e-12, 0.999
    for _ in range(200):
        a, b = lo + (hi - lo) / 3, hi - (hi - lo) / 3
        if M.bits_equal_bound(a, r, base) <= M.bits_equal_bound(b, r, base):
            hi = b
        else:
            lo = a
    return (lo + hi) / 2


def rate_for_budget(base: M.Base, r: float, budget: float, method: str = "bisect") -> float:
    """The smallest equal rate whose endless stack fits; every other measure rises with the rate.

    bisect: halves the falling branch. gradient: steps down the slope of the size with
    backtracking while it doesn't fit, and lowers the rate while it does.
    """
    best = size_minimum(base, r)
    if M.bits_equal_bound(best, r, base) > budget:
        raise InfeasibleBudget(f"the smallest stack has {M.bits_equal_bound(best, r, base):.3f} bits a key, the budget is {budget:.3f}")
    if method == "gradient":
        return _descend(base, r, budget, best)
    lo, hi = math.log(1e-15), math.log(best)
    for _ in range(100):
        mid = (lo + hi) / 2
        if M.bits_equal_bound(math.exp(mid), r, base) <= budget:
            hi = mid
        else:
            lo = mid
    return math.exp(hi)


def _descend(base: M.Base, r: float, budget: float, start: float) -> float:
    size = lambda x: M.bits_equal_bound(math.exp(x), r, base)
    x, step = math.log(start), 1.0
    for _ in range(400):
        if size(x) <= budget:
            y = x - step
            while size(y) > budget and step > 1e-14:
                step /= 2
                y = x - step
            if step <= 1e-14:
                break
            x = y
        else:
            slope = (size(x + 1e-7) - size(x - 1e-7)) / 2e-7
            x -= step * math.copysign(min(1.0, abs(slope)), slope)
            step /= 2
    return math.exp(x)


def truncate(a: float, r: float, psi: float, eps: float, base: M.Base, most: int = 101) -> int:
    """The smallest odd number of layers with every measure within eps of the endless stack's."""
    rest, bits = 1 - a, base.bits(a)
    for t in range(1, most, 2):
        # What the layers from t + 1 on would change: `pos` and `neg` are reaches of the next positive and negative layer.
        pos, neg = a ** ((t - 1) // 2) * a, a ** ((t + 1) // 2)
        off = (
            abs(psi * neg + (1 - psi) * a ** (t + 1) / (1 + a)), bits * (pos + r * neg) / rest, a ** (t + 1) / (1 + a),
            (a ** ((t - 1) // 2) + pos) / rest, 2 * neg / rest, a**t / rest,
        )
        if max(off) <= eps:
            return t
    return most


def _meets(rates: Sequence[float], c: Constraint) -> bool:
    if c.max_efpb is not None and M.efpb(rates) > c.max_efpb + 1e-12:
        return False
    return c.max_checks is None or max(M.probe_cost(rates)) <= c.max_checks + 1e-12


def inner_equal(base: M.Base, r: float, psi: float, c: Constraint, eps: float, method: str = "bisect") -> tuple[float, ...]:
    """Equal rates: the endless optimum, cut."""
    if c.bits_per_key is not None:
        a = rate_for_budget(base, r, c.bits_per_key, method)
    else:
        a = min(size_minimum(base, r), c.max_efpr / (1 - psi - c.max_efpr) if psi + c.max_efpr < 1 else 0.5)
    if c.max_efpb is not None:
        a = min(a, c.max_efpb / max(1e-12, 1 - c.max_efpb))
    rates = (a,) * truncate(a, r, psi, eps, base)
    if c.bits_per_key is not None and M.bits_equal_bound(a, r, base) > c.bits_per_key + 1e-9 or not _meets(rates, c):
        raise InfeasibleBudget("caps and budget can't be met together")
    return rates


def inner_discrete(base: M.Base, r: float, psi: float, c: Constraint, eps: float, most_bits: int = 40, max_pairs: int = 4, best: float = math.inf, grid: float = 1.0) -> tuple[float, ...]:
    """Whole fingerprint bits: breadth first over pairs of a negative and a positive layer.

    A state is what is spent, the accepted mass of other negatives so far, and the three
    reaches. It ends if that mass is no better than the best, if nothing is left to spend, if
    the queries that reach further are fewer than eps, or if another state is better in all.
    At most 400 states are kept of a level, the most promising ones.

    best: an error that is known to be met elsewhere; where nothing is better by eps, there is
    no result. grid: steps of rates in bits, so a base without whole bits can be searched too.
    """
    budget = c.bits_per_key
    choices = [(grid * k, base.bits(2.0 ** (-grid * k))) for k in range(1, round(most_bits / grid) + 1)]
    best_rates = None
    states = []
    for k, cost in choices:
        if cost > budget + 1e-12:
            break
        a = 2.0**-k
        states.append((cost, 0.0, 1.0, a, a, (k,)))
    for depth in range(max_pairs + 1):
        grown = []
        for bits, mass, rp, rf, ri, ks in states:
            total = mass + psi * rf + (1 - psi) * ri
            rates = [2.0**-k for k in ks]
            if total < best - 1e-15 and _meets(rates, c):
                best, best_rates = total, tuple(rates)
            if depth == max_pairs or psi * rf + (1 - psi) * ri < eps:
                continue
            for kn, cost_n in choices:
                after = bits + r * cost_n * rf
                if after > budget + 1e-12:
                    break
                an = 2.0**-kn
                kept = mass + (1 - psi) * ri * (1 - an)
                if kept >= best - eps:
                    break  # it rises with kn
                for kp, cost_p in choices:
                    spent = after + cost_p * rp * an
                    if spent > budget + 1e-12:
                        break
                    ap = 2.0**-kp
                    grown.append((spent, kept, rp * an, rf * ap, ri * an * ap, (*ks, kn, kp)))
        states = _undominated(grown)
        if not states:
            break
    if best_rates is None:
        raise InfeasibleBudget(f"no stack of {base.name} layers fits {budget} bits a key, or none is better than what is known")
    return best_rates


def _undominated(states: list[tuple], keep: int = 400) -> list[tuple]:
    """States that no other beats in spending, accepted mass and both error reaches; the most promising first."""
    out: list[tuple] = []
    for st in sorted(states, key=lambda x: (x[1] + x[3] + x[4], x[0])):
        if len(out) >= keep:
            break
        if not any(o[0] <= st[0] and o[1] <= st[1] and o[2] <= st[2] and o[3] <= st[3] and o[4] <= st[4] for o in out):
            out.append(st)
    return out


def polish(rates: Sequence[float], r: float, psi: float, base: M.Base, c: Constraint, rounds: int = 200, tolerance: float = 1e-9) -> tuple[float, ...]:
    """Rates of their own for each layer: a pattern search on their logarithms, never worse than its start."""

    def cost(logs: list[float]) -> float:
        rs = [math.exp(x) for x in logs]
        if max(rs) >= 1 or not _meets(rs, c):
            return math.inf
        if c.bits_per_key is not None:
            return M.efpr(rs, psi) if M.bits_total(rs, r, base) <= c.bits_per_key + 1e-12 else math.inf
        return M.bits_total(rs, r, base) if M.efpr(rs, psi) <= c.max_efpr + 1e-12 else math.inf

    x = [math.log(a) for a in rates]
    start = best = cost(x)
    step = 0.5
    moves = [[(i, 1)] for i in range(len(x))] + [[(i, 1), (j, -1)] for i in range(len(x)) for j in range(len(x)) if i != j]
    for _ in range(rounds):
        better = None
        for move in moves:
            for sign in (1, -1):
                y = list(x)
                for i, d in move:
                    y[i] += sign * d * step
                if (v := cost(y)) < best - 1e-15:
                    best, better = v, y
        if better is not None:
            x = better
        else:
            step /= 2
            if step < tolerance:
                break
    return tuple(math.exp(v) for v in x) if best <= start else tuple(rates)


def sweep(points: Sequence[tuple[int, float]], n_pos: int, base: M.Base, c: Constraint, inner: Callable[[float, float], tuple[float, ...]], eps: float) -> Plan:
    """The best plan over sizes of the frequent set.

    points: (m, psi) by rising psi. With the rates kept, psi higher by d lowers the error by
    at most d times the first layer's rate, and more negatives at one psi never help; so a
    point is passed over if the share it adds to the last one tried can't gain eps.
    """
    best: Plan | None = None
    last, bound = None, 1.0
    for m, psi in [(0, 0.0), *points]:
        if last is not None and (psi - last) * bound <= eps and (m, psi) != points[-1]:
            continue
        last = psi
        r = m / n_pos
        try:
            rates = inner(r, psi) if m else (flat_rate(base, c),)
        except InfeasibleBudget:
            continue
        got = Plan(tuple(rates), m, psi, base.name, M.efpr(rates, psi), M.bits_total(rates, r, base))
        bound = min(bound, max(rates[0], 1e-12) * 2)
        key = (lambda p: p.efpr) if c.bits_per_key is not None else (lambda p: p.bits)
        if best is None or key(got) < key(best) - 1e-15:
            best = got
    if best is None:
        raise InfeasibleBudget("no size of the frequent set meets the constraint")
    return best


def flat_rate(base: M.Base, c: Constraint) -> float:
    """The rate of a single layer under a constraint."""
    if c.max_efpr is not None:
        return c.max_efpr
    a = base.rate(c.bits_per_key)
    if base.discrete:
        k = math.floor(c.bits_per_key * base.f - base.c)
        if k < 1:
            raise InfeasibleBudget("not one fingerprint bit fits")
        a = 2.0**-k
    return a


def rates_for_budget(base: M.Base, r: np.ndarray, budget: float, rounds: int = 30) -> np.ndarray:
    """rate_for_budget for many ratios at once; nan where nothing fits.

    Newton's steps on the logarithm of the rate, from the flat filter's rate upwards: the size
    falls with the rate there, and where its slope ends before it fits, it never does.
    """
    x = np.full(len(r), math.log(2.0) * (base.c - base.f * budget))
    live = np.ones(len(r), bool)
    for _ in range(rounds):
        a = np.exp(x)
        flat, grow = (base.c - x / math.log(2.0)) / base.f, (1 + r * a) / (1 - a)
        over = flat * grow - budget
        slope = -grow / (math.log(2.0) * base.f) + flat * a * (r + 1) / (1 - a) ** 2
        live &= (slope < 0) | (over <= 0)
        step = np.where(live & (slope < 0), -over / np.where(slope < 0, slope, -1.0), 0.0)
        x = np.minimum(x + np.minimum(step, 1.0), -1e-3)
        if np.abs(step).max(initial=0.0) < 1e-13:
            break
    a = np.exp(x)
    return np.where(live & ((base.c - x / math.log(2.0)) / base.f * (1 + r * a) / (1 - a) <= budget + 1e-9), a, np.nan)


def _sweep_equal(points: Sequence[tuple[int, float]], n_pos: int, base: M.Base, c: Constraint, eps: float) -> list[tuple[float, int, float, float]]:
    """(error of the endless stack, m, psi, rate) of every size that fits, the best first."""
    m, psi = np.array(points, float).T
    a = rates_for_budget(base, m / n_pos, c.bits_per_key)
    error = (1 - psi) * a / (1 + a)
    order = np.argsort(np.where(np.isnan(error), np.inf, error), kind="stable")
    return [(float(error[i]), int(m[i]), float(psi[i]), float(a[i])) for i in order[: int((~np.isnan(error)).sum())][:64]]


def _tune_equal(points: Sequence[tuple[int, float]], n_pos: int, base: M.Base, c: Constraint, eps: float, polished: bool) -> Plan:
    """Equal rates under a bit budget and nothing else: all sizes at once, then the best is cut (and polished)."""
    found = [p for p in _sweep_equal(points, n_pos, base, c, eps)] if points else []
    a = flat_rate(base, c)
    best = Plan((a,), 0, 0.0, base.name, a, base.bits(a))
    for _, m, psi, rate in found[: 8 if polished else 1]:
        r = m / n_pos
        rates = (rate,) * truncate(rate, r, psi, eps / 3, base)
        if polished:
            rates = polish(rates, r, psi, base, c, tolerance=eps / 3)
        got = Plan(rates, m, psi, base.name, M.efpr(rates, psi), M.bits_total(rates, r, base))
        if got.efpr < best.efpr - 1e-15:
            best = got
    return best


def tune(points: Sequence[tuple[int, float]], n_pos: int, c: Constraint, base: str = "bloom", eps: float = 1e-4, polished: bool = False, method: str = "bisect", grid: float | None = None) -> Plan:
    """The best size of the frequent set and the best rates for it.

    Equal rates: within eps of the best equal-rate stack, a third of it each for the sweep, the
    search and the cut. Whole bits, or a grid of rates for any base (steps in bits): as near as
    the capped search of `inner_discrete` gets. polished: the best equal-rate stacks, each with
    rates of its own for its layers.
    """
    b = M.BASES[base]
    if b.discrete or grid is not None:
        known = [math.inf]

        def search(r: float, psi: float) -> tuple[float, ...]:
            rates = inner_discrete(b, r, psi, c, eps / 3, best=known[0], grid=grid or 1.0)
            known[0] = min(known[0], M.efpr(rates, psi))
            return rates

        return sweep(points, n_pos, b, c, search, eps / 3)
    if c.bits_per_key is not None and c.max_efpb is None and c.max_checks is None and method == "bisect":
        return _tune_equal(points, n_pos, b, c, eps, polished)

    def inner(r: float, psi: float) -> tuple[float, ...]:
        rates = inner_equal(b, r, psi, c, eps / 3, method)
        return polish(rates, r, psi, b, c, tolerance=eps / 3) if polished else rates

    return sweep(points, n_pos, b, c, inner, eps / 3)


def zipf_points(n: int, eta: float, known: float = 0.5, unseen: float = 0.0, steps: int = 2000) -> list[tuple[int, float]]:
    """Share curve of a Zipf workload of n values at sizes spaced by ratio, for analytic runs at any scale."""

    def harmonic(m: int) -> float:
        if m <= 1000:
            return sum(k**-eta for k in range(1, m + 1))
        head = sum(k**-eta for k in range(1, 1001))
        tail = math.log(m / 1000) if eta == 1 else (m ** (1 - eta) - 1000 ** (1 - eta)) / (1 - eta)
        return head + tail + (m**-eta - 1000**-eta) / 2

    whole, top = harmonic(n), int(n * known)
    sizes = sorted({max(1, round(math.exp(math.log(top) * i / steps))) for i in range(steps + 1)})
    return [(m, (1 - unseen) * harmonic(m) / whole) for m in sizes]


def beats_flat(r: float, psi: float, target: float, base: M.Base, step: float = 0.001) -> bool:
    """Whether some k up to psi shows that a stack of that error is smaller than a flat filter."""
    return any(r <= _least_ratio(k, target, base) for k in (i * step for i in range(1, int(psi / step + 1e-9) + 1)))


def _least_ratio(k: float, target: float, base: M.Base) -> float:
    if k >= 1 - target:
        return -math.inf
    return math.log(1 / (1 - k)) / (math.log((1 - k) / target) + base.c) * (1 - k - target) / target - 1


def benefit_grid(grid: DataFrame, base: M.Base, steps: int = 1000) -> DataFrame:
    """Adds `beats`: the test over k in thousandths up to psi, on a grid of (r, psi, target)."""
    k = F.explode(F.transform(F.sequence(F.lit(1), F.lit(steps - 1)), lambda i: i / steps))
    rows = grid.withColumn("k", k).where(F.col("k") <= F.col("psi") + 1e-9)
    ok = F.col("k") < 1 - F.col("target")
    bound = F.log(1 / (1 - F.col("k"))) / (F.log((1 - F.col("k")) / F.col("target")) + base.c) * (1 - F.col("k") - F.col("target")) / F.col("target") - 1
    return rows.groupBy("r", "psi", "target").agg(F.coalesce(F.max(F.when(ok, F.col("r") <= bound)), F.lit(False)).alias("beats"))


def benefit_frontier(grid: DataFrame, base: M.Base, steps: int = 1000) -> DataFrame:
    """(r, target, psi_min): the least k for which the test holds, null if none."""
    rows = grid.select("r", "target").distinct().withColumn("k", F.explode(F.transform(F.sequence(F.lit(1), F.lit(steps - 1)), lambda i: i / steps)))
    ok = F.col("k") < 1 - F.col("target")
    bound = F.log(1 / (1 - F.col("k"))) / (F.log((1 - F.col("k")) / F.col("target")) + base.c) * (1 - F.col("k") - F.col("target")) / F.col("target") - 1
    return rows.groupBy("r", "target").agg(F.min(F.when(ok & (F.col("r") <= bound), F.col("k"))).alias("psi_min"))


def space_saving(r: float, psi: float, target: float, base: M.Base, exact: bool = False) -> float:
    """Bits a key that a stack saves at equal error, at least 0. exact uses the exact limit error for the cap."""
    cap = target / (1 - psi - target) if exact else target / (1 - psi)
    if psi >= 1 or exact and psi + target >= 1:
        cap = 0.999
    a = min(cap, size_minimum(base, r), 0.999)
    return max(0.0, base.bits(target) - M.bits_equal_bound(a, r, base))


def saving_grid(grid: DataFrame, target: float, base: M.Base, steps: int = 10_000) -> DataFrame:
    """(r, psi, saved, regime) with the layer rate in ten-thousandths up to its cap.

    regime: `none` nothing saved; `plateau` the size-minimal rate is under the cap; else `gain`.
    """
    rows = grid.withColumn("a", F.explode(F.transform(F.sequence(F.lit(1), F.lit(steps - 1)), lambda i: i / steps))).withColumn("cap", F.lit(target) / (1 - F.col("psi")))
    size = M.bits_equal_bound_col(F.col("a"), F.col("r"), base)
    rows = rows.withColumn("size", size).withColumn("inside", F.col("a") <= F.col("cap") + 1e-9)
    got = rows.groupBy("r", "psi").agg(F.min(F.when(F.col("inside"), F.col("size"))).alias("small"), F.min("size").alias("least"))
    saved = F.greatest(F.lit(0.0), F.lit(base.bits(target)) - F.col("small"))
    regime = F.when(saved <= 1e-9, "none").when(F.col("small") <= F.col("least") + 1e-9, "plateau").otherwise("gain")
    return got.select("r", "psi", saved.alias("saved"), regime.alias("regime"))
