"""Closed forms that go with the router. Bounds are ratios; times 100 beside an imbalance."""

from __future__ import annotations

import math

def deviation_bound(epsilon: float, m: int) -> float:
    """Bound on the probability that a summary's relative error reaches epsilon (Markov)."""
    return (1 - epsilon) / (epsilon**2 * m)


def expected_error_bound(epsilon: float) -> float:
    """Bound on a heavy key's mean over-count on streams in random order; measured, never asserted on one stream."""
    return 1 - epsilon


def greedy_ratio(k: int) -> float:
    """Makespan of largest-first placement over the best, at most."""
    return 4 / 3 - 1 / (3 * k)


def harmonic(n: int, alpha: float) -> float:
    return math.fsum(i**-alpha for i in range(1, n + 1))


def zipf_probability(rank: int, n: int, alpha: float) -> float:
    return rank**-alpha / harmonic(n, alpha)


def heavy_count(theta: float, n: int, alpha: float) -> int:
    """Keys of a Zipf stream with probability theta or more."""
    h = harmonic(n, alpha)
    return sum(1 for i in range(1, n + 1) if i**-alpha / h >= theta)


def heavy_count_bound(theta: float, n: int, alpha: float) -> float:
    return (theta * harmonic(n, alpha)) ** (-1 / alpha) - 1


def sparse_mass(m: int, theta: float, n: int, alpha: float) -> float:
    """Tuples of keys that are not heavy."""
    return m * (1 - harmonic(heavy_count(theta, n, alpha), alpha) / harmonic(n, alpha))


def bucket_residual_bound(m_sparse: float, k: int, mu: float) -> float:
    return m_sparse / (k * mu)


def case_of(top: int, m: int, k: int, theta: float) -> int:
    """By the largest frequency: 1: it exceeds m / k; 2: it is heavy but does not; 3: no key is heavy."""
    if top * k > m:
        return 1
    return 2 if m and top >= theta * m else 3


def error_bound(case: int, k: int, mu: float, theta: float) -> float:
    """Expected excess over the best imbalance, at most."""
    return (0.0, (mu + 1) / mu, (1 + mu * k * theta) / mu)[case - 1]


def overall_bound(k: int, mu: float, theta: float) -> float:
    return max(error_bound(c, k, mu, theta) for c in (1, 2, 3))


def in_safe_regime(k: int, mu: float, theta: float) -> bool:
    """Where the quality bound 1 + theta holds: mu >= 1 / theta >= k."""
    return mu >= 1 / theta >= k


def suggest_params(k: int, alpha_min: float | None = None, n: int = 10_000) -> dict[str, float]:
    """Threshold, precision and buckets for k instances.

    Without knowledge of the stream, the safe regime. With a lower bound on its
    exponent, the most frequent key's least probability, if that is below 1 / k.
    """
    theta = 1 / k if alpha_min is None else min(1 / k, zipf_probability(1, n, alpha_min))
    return {"theta": theta, "epsilon": theta / 2, "mu": max(2.0, math.ceil(1 / theta))}


def learn_bits(k: int, mu: float, epsilon: float, m: int, n: int) -> float:
    """Bits held while learning, constants dropped."""
    return (k * mu + 1 / epsilon) * math.log2(m) + math.log2(n)


def stored_bits(k: int, mu: float, theta: float, n: int) -> float:
    return (k * mu + 1 / theta) * math.log2(n)


def build_steps(k: int, mu: float, epsilon: float) -> float:
    b = k * mu + 1 / epsilon
    return b * math.log2(b)
