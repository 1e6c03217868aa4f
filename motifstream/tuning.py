"""Rates and budgets of all methods. `theory` uses the stated constants, `practical` small ones; any rate can be set directly."""

from __future__ import annotations

import math
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Tuning:
    c: float = 1.0
    #: Power of the accuracy in the light part's prefix rate; 1 is the literal form, which misses its error bound.
    prefix_eps_power: int = 2
    overrides: dict[str, float] = field(default_factory=dict)

    @staticmethod
    def theory() -> Tuning:
        return Tuning()

    @staticmethod
    def practical(**overrides: float) -> Tuning:
        return Tuning(c=0.02, overrides=overrides)

    def rate(self, name: str, value: float) -> float:
        return min(1.0, self.overrides.get(name, value))


def level_schedule(tau: float, eps: float, n: int, tuning: Tuning) -> list[tuple[int, float, float]]:
    """(level, prefix rate, vertex rate); the last level sees the whole stream."""
    top = max(0, math.ceil(math.log2(max(1.0, math.sqrt(tau)))))
    per_level = 10 * tuning.c * math.log(max(2, n)) / eps**2
    scale = tuning.overrides.get("vertex_scale")
    return [(i, min(1.0, 2**i / math.sqrt(tau)) if i < top else 1.0, min(1.0, (scale if scale is not None else per_level) / 2**i)) for i in range(top + 1)]


def prefix_rate(tau: float, eps: float, tuning: Tuning) -> float:
    return tuning.rate("prefix", tuning.c / (eps**tuning.prefix_eps_power * math.sqrt(tau)))


def subroutine_rate(lam: float, eps: float, n: int, cap: float, c: float = 1.0) -> float:
    return min(1.0, lam * c * math.log(max(2, n)) / (eps**2 * math.sqrt(cap)))


def diamond_vertex_rate(size: float, tau: float, eps: float, n: int, tuning: Tuning) -> float:
    scale = tuning.overrides.get("diamond_vertex_scale")
    return min(1.0, (scale if scale is not None else tuning.c * math.log(max(2, n)) ** 3 / eps**2) * size / math.sqrt(tau))


def diamond_edge_rate(size: float, eps: float, n: int, tuning: Tuning) -> float:
    scale = tuning.overrides.get("diamond_edge_scale")
    return min(1.0, (scale if scale is not None else tuning.c * math.log(max(2, n)) / eps**2) / size)


def level_grid(eps: float, n: int) -> list[tuple[int, float, float]]:
    """(shift number, shift, size): sizes shift * 2^k up to n."""
    shifts = max(1, math.ceil(math.log(2) / math.log(1 + eps)))
    return [(i, (1 + eps) ** i, (1 + eps) ** i * 2**k) for i in range(shifts) for k in range(1, max(2, math.ceil(math.log2(max(2, n)))))]


def moment_budget(eps: float, tau: float, n: int, delta: float = 0.1) -> tuple[int, int]:
    """(groups, probes per group) of the second-moment estimate; relative variance of a probe is at most 8."""
    gamma = eps * min(1.0, eps * tau / n**2)
    return max(1, math.ceil(8 * math.log(1 / delta))), max(1, math.ceil(8 / gamma**2))


def pair_rate(eps: float, tau: float, n: int) -> float:
    return min(1.0, 6 * n**2 * math.log(max(2, n)) / (eps**4 * tau**2))


def l2_budget(eps: float, tau: float, n: int, c: float = 1.0) -> int:
    return max(1, math.ceil(c * (n**2 + tau) / (eps**2 * tau) * math.log(max(2, n))))


def three_pass_rate(tau: float, eps: float, n: int, tuning: Tuning) -> float:
    return tuning.rate("three_pass", tuning.c * math.log(max(2, n)) / (eps**2 * tau**0.25))


def thinning(p: float) -> tuple[float, float]:
    """(share of 'both', rate at which a node survives) that make the nodes of an edge's graph independent; p up to 5/9."""
    p = min(p, 0.55)
    q = ((1 - 0.8 * p) - math.sqrt(1 - 1.6 * p)) / (2 * p)
    return q, p * (0.4 + q)


def eta_for(eps: float) -> float:
    """Threshold constant that keeps the bias within eps."""
    return 164 / eps


def detect_rate(tau: float, c: float) -> float:
    return min(1.0, c / math.sqrt(tau))


#: Space formulas by result; m edges, n vertices, t cycles, d largest degree, e accuracy.
BOUNDS = {
    "triangles_random_order": lambda m, n, t, d, e: m / math.sqrt(t) / e**2,
    "triangles_earlier": lambda m, n, t, d, e: m / math.sqrt(t) / e**4.5,
    "triangles_lower": lambda m, n, t, d, e: m / math.sqrt(t),
    "diamonds": lambda m, n, t, d, e: m / math.sqrt(t) / e**5,
    "adjacency_earlier": lambda m, n, t, d, e: m / t**0.375,
    "moments": lambda m, n, t, d, e: n**4 / t**2 / e**4,
    "l2": lambda m, n, t, d, e: d + n**2 / t / e**2,
    "three_pass": lambda m, n, t, d, e: m / t**0.25 / e**2,
    "four_pass_earlier": lambda m, n, t, d, e: m**2 / t / e**2,
    "detect": lambda m, n, t, d, e: m**1.5 / t**0.75,
    "counters": lambda m, n, t, d, e: n / e**2,
    "four_cycles_lower": lambda m, n, t, d, e: m / math.sqrt(t),
}


def space_bound(result: str, *, m: float, n: float, t: float, max_degree: float = 1, eps: float = 1.0) -> float:
    return BOUNDS[result](m, n, t, max_degree, eps)


def cheapest_method(m: float, n: float, t: float, eps: float = 1.0) -> str:
    """The arbitrary-order four-cycle method with the smallest bound."""
    return min(("three_pass", "four_pass_earlier", "detect"), key=lambda x: space_bound(x, m=m, n=n, t=t, eps=eps))
