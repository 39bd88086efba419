"""Closed forms: giant component, cost of ordering accesses by a sort, access bounds and running times."""

from __future__ import annotations

import math

#: Fixed value: the break-even width that is reported for 200M vertices; the formula itself gives about 41.66.
BREAKEVEN_AS_PRINTED = 73.01


def giant_fraction_expected(c: float) -> float:
    """Share of vertices in the giant component of a random graph with c*n edges: x = 1 - exp(-2cx), 0 up to c = 1/2."""
    if c <= 0.5:
        return 0.0
    x = 1.0
    for _ in range(100_000):
        nxt = 1 - math.exp(-2 * c * x)
        if abs(nxt - x) < 1e-15:
            break
        x = nxt
    return x


def giant_fraction_series(c: float, terms: int = 200) -> float:
    """The same by its power series in 2c*exp(-2c), summed through logarithms."""
    logs = math.log(2 * c) - 2 * c
    return 1 - sum(math.exp((k - 1) * math.log(k) - math.lgamma(k + 1) + k * logs) for k in range(1, terms + 1)) / (2 * c)


def sort_access_cost(n: float, w: float, b: float | None = None) -> float:
    """Cost of radix-sorting the requests by block of w, in sequential passes; b bits a pass, log2(w) at best."""
    b = math.log2(w) if b is None else b
    return 4 * (math.log2(n) - math.log2(w)) * (1 + math.ceil(2**b / w)) / b


def coalescing_breakeven_closed(n: float) -> float:
    return 2 ** (8 / 41 * math.log2(n))


def coalescing_breakeven_solved(n: float) -> float:
    """The width at which 8(log n - log w)/log w = w."""
    lo, hi = 1.0000001, float(n)
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if 8 * (math.log2(n) - math.log2(mid)) / math.log2(mid) > mid else (lo, mid)
    return (lo + hi) / 2


def sort_beats_direct(n: float, w: float) -> bool:
    return sort_access_cost(n, w) < w


def relabel_saving_lower_bound(n: int, rounds: int) -> list[float]:
    """Random accesses saved in each round at least: 0, n/2, n/2 + n/4, ..."""
    return [n * (1 - 0.5**i) for i in range(rounds)]


def base_access_bound(n: float, m: float) -> float:
    return 2 * m * math.log2(n)


def staged_access_bound(n: float, m: float, q: float, form: str = "sum") -> float:
    """Expected random accesses of the staged method: each group weighted by its chance to be outside the giant component."""
    size, groups = q * n, m / (q * n)
    if form == "simplified":
        f = giant_fraction_expected(q)
        return 2 * size * (math.log2(n) + (groups - 1) * (1 - f * f) * math.log2((1 - f) * n + 1))
    if form != "sum":
        raise ValueError(f"unknown form {form!r}")
    total = 0.0
    for k in range(math.ceil(groups)):
        f = giant_fraction_expected(k * q) if k else 0.0
        total += (1 - f * f) * 2 * size * math.log2((1 - f) * n + 1)
    return total


def lemma1_derived(n: float, m: float, q: float) -> float:
    """Saved accesses by the last line of the derivation; use this one."""
    return base_access_bound(n, m) - staged_access_bound(n, m, q, "simplified")


def lemma1_as_printed(n: float, m: float, q: float) -> float:
    """The closing form as stated, which exceeds what it bounds; for reports only."""
    f = giant_fraction_expected(q)
    return (2 * m - 2 * q * n - m / (q * n) * (1 - f * f)) * math.log2(n)


def relabel_cost_bound(n: float, m: float, q: float) -> float:
    return 2 * m - 2 * q * n


def pram_cost(which: str, n: float, m: float, p: float, q: float = 1.0) -> float:
    """Steps with p processors, up to a constant."""
    log = math.log2(n)
    return {"base": (m + n) / p * log**2, "staged": m / (p * q * n) * (q * n + n) * log**2, "update": m / p * log}[which]


def choose_q(n: int, m: int, barrier: float = 0.0) -> float:
    """The group factor with the least expected accesses, relabelling and barriers counted in."""
    top = max(m / max(n, 1), 0.51)
    grid = [x for x in (0.6, 0.75, 1.0, 1.5, 2.0, 3.0, 4.0) if x < top] + [top]
    return min(grid, key=lambda q: staged_access_bound(n, m, q) + max(0.0, relabel_cost_bound(n, m, q)) + barrier * math.ceil(m / (q * n)))
