"""Closed forms: how far an estimate from k samples may be off, and how many samples a target needs."""

from __future__ import annotations

import math


def envelope(k: int) -> float:
    """The conjectured ceiling of the relative standard deviation, for any weights."""
    return 1 / math.sqrt(k - 1) if k >= 2 else math.inf


def unit_variance(n: int, k: int) -> float:
    """Exact variance for n unit weights."""
    return n * (n - k) / (k - 1) if k >= 2 else math.inf


def unit_rsd(n: int, k: int) -> float:
    """Exact relative standard deviation for n unit weights."""
    return math.sqrt((1 - k / n) / (k - 1)) if k >= 2 else math.inf


def tail_under(k: int, eps: float) -> float:
    """Chance to fall short by more than a share ``eps`` of the truth, eps up to 1."""
    return math.exp(-k * eps * eps / 2)


def tail_over(k: int, eps: float) -> float:
    """Chance to exceed the truth by more than a share ``eps``."""
    if eps <= 1:
        return math.exp(-k * eps * eps / 6)
    return (math.exp(eps / (1 + eps)) / (1 + eps)) ** (k + 1)


def tail_over_any(k: int, eps: float) -> float:
    """The sharper form of the upper tail, for any positive eps."""
    return (math.exp(eps / (1 + eps)) / (1 + eps)) ** (k + 1)


def tail_two_sided(k: int, eps: float) -> float:
    """Chance that the relative error exceeds ``eps``, eps up to 1."""
    return 2 * math.exp(-k * eps * eps / 6)


def k_for_rsd(eps: float) -> int:
    """Samples for a relative standard deviation of ``eps`` by the envelope."""
    return math.ceil(1 + round(1 / (eps * eps), 9))


def k_for_tail(eps: float, p: float) -> int:
    """Samples so that the error exceeds ``eps`` with probability ``p`` at most (proved bound)."""
    return math.ceil(6 * math.log(2 / p) / (eps * eps))


def choose_k(eps: float, p: float | None = None) -> tuple[int, str]:
    """The sample size and which result it rests on."""
    return (k_for_rsd(eps), "envelope") if p is None else (k_for_tail(eps, p), "tail")


def miss_bound(fraction: float, k: int) -> float:
    """Chance that a part holding this fraction of the weight has none of the first k items."""
    return min(1.0, math.exp(-k / 6) + math.exp(-fraction * k / 2))


def small_sum_limit(threshold: float, delta: float) -> float:
    """Weight that an unseen part stays below with confidence 1 - delta, given the k-th priority."""
    return threshold * math.log(1 / delta)


def expected_above(total: float, heavy: float, threshold: float, n_heavy: int = 0) -> float:
    """Expected number of priorities above a threshold: heavier items surely, the others in proportion."""
    return n_heavy + (total - heavy) / threshold
