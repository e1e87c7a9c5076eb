"""Error, size, robustness and work of stacked filters, as formulas.

Layers count from 1; odd layers hold positives, even ones frequent negatives; `rates` are the
layers' false-positive rates. All measures are sums over three reach vectors: the chance that
a positive, a frequent negative, or any other negative gets as far as layer l (T + 1: through
all of them). A positive passes positive layers for sure, a frequent negative the negative ones.

`r` is the number of frequent negatives over that of positives, `psi` the share of negative
queries that they draw. Sizes are in bits for each positive. Each measure comes as a function
of numbers and, with suffix `_col`, of columns.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Base:
    """A flat filter's size function (c - log2 a) / f; discrete bases have rates 2^-k only."""

    name: str
    c: float
    f: float
    discrete: bool = False

    def bits(self, rate: float) -> float:
        return (self.c - math.log2(rate)) / self.f

    def rate(self, bits: float) -> float:
        return min(1.0, 2.0 ** (self.c - self.f * bits))

    def bits_col(self, rate: Column) -> Column:
        return (F.lit(self.c) - F.log2(rate)) / F.lit(self.f)

    def rate_col(self, bits: Column) -> Column:
        return F.least(F.lit(1.0), F.pow(F.lit(2.0), F.lit(self.c) - F.lit(self.f) * bits))


#: Constants of published flat filters.
BASES = {
    b.name: b
    for b in (
        Base("bloom", 0.0, math.log(2)),
        Base("cuckoo", 3.0, 0.95, True),
        Base("cuckoo_semi", 2.0, 0.95, True),
        Base("quotient", 2.125, 0.95, True),
        Base("xor", 0.0, 1 / 1.23, True),
        Base("bound", 0.0, 1.0),
    )
}


def snap_rate(rate: float) -> float:
    """The largest rate 2^-k that isn't above `rate`."""
    return 2.0 ** -max(1, math.ceil(-math.log2(rate) - 1e-12))


def reach(rates: Sequence[float]) -> tuple[list[float], list[float], list[float]]:
    """Reach of layers 1 to T + 1 for positives, frequent and other negatives."""
    p, f, i = [1.0], [1.0], [1.0]
    for layer, a in enumerate(rates, 1):
        p.append(p[-1] * (1.0 if layer % 2 else a))
        f.append(f[-1] * (a if layer % 2 else 1.0))
        i.append(i[-1] * a)
    return p, f, i


def check_layers(n: int) -> None:
    """A last negative layer accepts whatever it says, so stacks have an odd number of layers."""
    if n < 1 or n % 2 == 0:
        raise ValueError(f"a stack needs an odd number of layers, not {n}")


def err_frequent(rates: Sequence[float]) -> float:
    return reach(rates)[1][-1]


def err_infrequent(rates: Sequence[float]) -> float:
    i = reach(rates)[2]
    return i[-1] + sum(i[k] * (1 - rates[k]) for k in range(1, len(rates), 2))


def efpr(rates: Sequence[float], psi: float) -> float:
    return psi * err_frequent(rates) + (1 - psi) * err_infrequent(rates)


def efpr_equal(a: float, layers: int, psi: float) -> float:
    return psi * a ** ((layers + 1) // 2) + (1 - psi) * (a + a ** (layers + 1)) / (1 + a)


def efpr_limit(a: float, psi: float) -> float:
    return (1 - psi) * a / (1 + a)


def bits_positive(rates: Sequence[float], base: Base) -> float:
    p = reach(rates)[0]
    return sum(base.bits(rates[k]) * p[k] for k in range(0, len(rates), 2))


def bits_negative(rates: Sequence[float], r: float, base: Base) -> float:
    f = reach(rates)[1]
    return r * sum(base.bits(rates[k]) * f[k] for k in range(1, len(rates), 2))


def bits_total(rates: Sequence[float], r: float, base: Base) -> float:
    return bits_positive(rates, base) + bits_negative(rates, r, base)


def bits_equal_bound(a: float, r: float, base: Base) -> float:
    return base.bits(a) * (1 + r * a) / (1 - a)


def size_tail_bound(n_pos: int, k: float, a_min: float, a_max: float, r: float, base: Base) -> float:
    """Chance that the built size is off its mean by the share k, at most."""
    spread = base.bits(a_min) * (1 - a_min) / (base.bits(a_max) * (1 - a_max))
    return a_max / k**2 * spread**2 * (1 + r) / (1 + r * a_min) ** 2 / n_pos


def efpb(rates: Sequence[float]) -> float:
    """The highest rate under any workload that doesn't depend on the hashes."""
    return err_infrequent(rates)


def efpb_printed_limit(a: float) -> float:
    """A looser bound for equal rates; the exact limit is a / (1 + a)."""
    return a / (1 - a)


def flat_efpb(a: float) -> float:
    return a


def efpr_shift(rates: Sequence[float], psi: float, psi2: float) -> float:
    return (psi2 - psi) * (err_frequent(rates) - err_infrequent(rates))


def break_even_loss(rates: Sequence[float], psi: float, r: float, base: Base) -> float:
    """Share of psi that may vanish before a flat filter of equal size is better; 0 to 1."""
    flat = base.rate(bits_total(rates, r, base))
    m1, m2 = err_frequent(rates), err_infrequent(rates)
    if m2 <= flat:
        return 1.0
    least = (m2 - flat) / (m2 - m1)
    return max(0.0, min(1.0, 1 - least / psi)) if psi else 0.0


def build_cost(rates: Sequence[float], n_pos: float, n_freq: float, c_insert: float = 1.0, c_query: float = 1.0) -> float:
    """Inserts and queries of a build. Positives are queried at even layers, negatives at odd ones but the last."""
    p, f, _ = reach(rates)
    t = len(rates)
    cost = n_pos * sum((c_insert if k % 2 == 0 else c_query) * p[k] for k in range(t))
    return cost + n_freq * sum((c_query if k % 2 == 0 else c_insert) * f[k] for k in range(t - (t > 1)) if t > 1)


def build_cost_bound(a: float, n_pos: float, n_freq: float, c_insert: float = 1.0, c_query: float = 1.0) -> float:
    both = c_insert + c_query
    return n_pos * both / (1 - a) + n_freq * c_query + n_freq * both * a / (1 - a)


def probe_cost(rates: Sequence[float]) -> tuple[float, float, float]:
    """Mean layers probed by a positive, a frequent negative, any other negative."""
    return tuple(sum(v[:-1]) for v in reach(rates))


def probe_cost_bounds(a: float) -> tuple[float, float, float]:
    return 2 / (1 - a), (1 + 2 * a) / (1 - a), 1 / (1 - a)


def frontier(bits: Sequence[float], base: Base) -> list[tuple[float, float]]:
    """Error of a flat filter at each budget of bits for each element."""
    return [(b, base.rate(b)) for b in bits]


# Columns. `rates` is an array<double> column.


def _fold(rates: Column, step, start: Column, out) -> Column:
    """Fold over (layer, rate) with a struct as state."""
    layered = F.transform(rates, lambda a, i: F.struct((i + 1).alias("l"), a.alias("a")))
    return F.aggregate(layered, start, step, out)


def _odd(l: Column) -> Column:
    return l % 2 == 1


def err_frequent_col(rates: Column) -> Column:
    return _fold(rates, lambda s, x: s * F.when(_odd(x["l"]), x["a"]).otherwise(F.lit(1.0)), F.lit(1.0), lambda s: s)


def err_infrequent_col(rates: Column) -> Column:
    start = F.struct(F.lit(1.0).alias("reach"), F.lit(0.0).alias("kept"))

    def step(s: Column, x: Column) -> Column:
        kept = s["kept"] + F.when(_odd(x["l"]), F.lit(0.0)).otherwise(s["reach"] * (F.lit(1.0) - x["a"]))
        return F.struct((s["reach"] * x["a"]).alias("reach"), kept.alias("kept"))

    return _fold(rates, step, start, lambda s: s["reach"] + s["kept"])


def efpr_col(rates: Column, psi: Column) -> Column:
    return psi * err_frequent_col(rates) + (F.lit(1.0) - psi) * err_infrequent_col(rates)


def efpr_equal_col(a: Column, layers: Column, psi: Column) -> Column:
    return psi * F.pow(a, (layers + 1) / 2) + (F.lit(1.0) - psi) * (a + F.pow(a, layers + 1)) / (F.lit(1.0) + a)


def _sum_reach(rates: Column, cost, passes) -> Column:
    """Sum over layers of reach * cost(layer, rate), where passes(layer, rate) multiplies the reach."""
    start = F.struct(F.lit(1.0).alias("reach"), F.lit(0.0).alias("total"))

    def step(s: Column, x: Column) -> Column:
        return F.struct((s["reach"] * passes(x["l"], x["a"])).alias("reach"), (s["total"] + s["reach"] * cost(x["l"], x["a"])).alias("total"))

    return _fold(rates, step, start, lambda s: s["total"])


def _positive(l: Column, a: Column) -> Column:
    return F.when(_odd(l), F.lit(1.0)).otherwise(a)


def _frequent(l: Column, a: Column) -> Column:
    return F.when(_odd(l), a).otherwise(F.lit(1.0))


def bits_positive_col(rates: Column, base: Base) -> Column:
    return _sum_reach(rates, lambda l, a: F.when(_odd(l), base.bits_col(a)).otherwise(F.lit(0.0)), _positive)


def bits_negative_col(rates: Column, r: Column, base: Base) -> Column:
    return r * _sum_reach(rates, lambda l, a: F.when(_odd(l), F.lit(0.0)).otherwise(base.bits_col(a)), _frequent)


def bits_equal_bound_col(a: Column, r: Column, base: Base) -> Column:
    return base.bits_col(a) * (F.lit(1.0) + r * a) / (F.lit(1.0) - a)


def probe_cost_cols(rates: Column) -> tuple[Column, Column, Column]:
    one = lambda l, a: F.lit(1.0)
    return tuple(_sum_reach(rates, one, p) for p in (_positive, _frequent, lambda l, a: a))


def build_cost_col(rates: Column, n_pos: Column, n_freq: Column, c_insert: float = 1.0, c_query: float = 1.0) -> Column:
    ins, ask = F.lit(c_insert), F.lit(c_query)
    last = F.size(rates)
    p = _sum_reach(rates, lambda l, a: F.when(_odd(l), ins).otherwise(ask), _positive)
    f = _sum_reach(rates, lambda l, a: F.when(l == last, F.lit(0.0)).when(_odd(l), ask).otherwise(ins), _frequent)
    return n_pos * p + n_freq * f
