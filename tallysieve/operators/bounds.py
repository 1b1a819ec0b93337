"""Tail bounds and the sample sizes that they ask for."""

from __future__ import annotations

import math


def chernoff(mu: float, eps: float, side: str = "upper") -> float:
    """Tail of a sum of independent 0/1 variables beyond (1 +- eps) mu, for eps in [0, 1]."""
    return math.exp(-eps * eps * mu / (3 if side == "upper" else 2))


def tail_random(n: float, p: float, eps: float) -> float:
    return 2 * math.exp(-eps * eps * p * n / 3)


def tail_chebyshev(mu: float, eps: float) -> float:
    return 1 / (eps * eps * mu)


def tail_median(r: float) -> float:
    """Chance that the median of r estimates fails, if each fails with chance 1/4."""
    return math.exp(-r / 12)


def reps_for(delta: float) -> float:
    return 12 * math.log(1 / delta)


def space_median(eps: float, delta: float) -> float:
    """Stored values of the median of repetitions, each failing with chance 1/4."""
    return 48 * math.log(1 / delta) / eps**2


def space_random(eps: float, delta: float) -> float:
    return 3 * math.log(2 / delta) / eps**2


def space_concentrated(eps: float, delta: float, factor: float = 1.0) -> float:
    """The constant is not known in general; ``factor`` scales that of a fully random function."""
    return factor * space_random(eps, delta)


def space_chebyshev(eps: float, delta: float) -> float:
    return 1 / (delta * eps**2)


def plan_threshold(eps: float, delta: float, n: float, regime: str = "concentrated") -> float:
    """The sampling chance p that keeps n p at the regime's size."""
    size = {"concentrated": space_concentrated, "random": space_random, "chebyshev": space_chebyshev, "constant": lambda e, _: 4 / e**2}[regime](eps, delta)
    return min(1.0, size / n)


def tail_bottom_k(k: float, eps: float, side: str = "both") -> float:
    """Tail of k / h(k): estimates above (1 + eps) n, below (1 - eps) n, or either, as for a random function."""
    high = math.exp(-k * eps**2 / (2 * (1 + eps)))
    low = math.exp(-k * eps**2 / (3 * (1 - eps))) if eps < 1 else 0.0
    return {"high": high, "low": low, "both": min(1.0, high + low)}[side]


def tail_frequency(f: float, k: float, eps: float) -> float:
    """For a share f found among the k least hashes; the exponent's constant comes from eps/3 for each of two events."""
    return min(1.0, 2 * math.exp(-f * k * (eps / 3) ** 2 / 3))


def interval(estimate: float, k: float, delta: float) -> tuple[float, float]:
    """Where the truth lies with chance 1 - delta, by inverting the fully random tail."""
    eps = math.sqrt(3 * math.log(2 / delta) / k) if k else float("inf")
    return estimate / (1 + eps), estimate / (1 - eps) if eps < 1 else float("inf")


def expected_updates(n: float, k: float) -> float:
    """Queue updates of a bottom-k pass over n keys in random order."""
    return k * (1 + math.log(max(n / k, 1.0)))
