"""From noise to guarantee, and back, for thresholded Gaussian histograms.

A tuple of at most ``tuple_words`` words adds a vector with L2 norm at most ``k`` and
entries at most ``m``. Noise with deviation ``sigma`` on the observed words and a threshold
that fresh words pass with small probability give (epsilon, delta).

Spark has no inverse error function, so all of this is driver arithmetic; plans only see
the resulting literals.
"""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class Guarantee:
    epsilon: float
    delta: float
    threshold: float
    sigma: float
    tail: float  #: chance that some fresh word of a tuple passes the threshold


def normal_tail(x: float) -> float:
    return 0.5 * math.erfc(x / math.sqrt(2))


def tail_quantile(p: float) -> float:
    """x with ``normal_tail(x) == p``; by bisection on the tail itself, so tiny p stay exact."""
    if not 0 < p < 1:
        raise ValueError("the probability must lie between 0 and 1")
    low, high = -40.0, 40.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if normal_tail(mid) > p else (low, mid)
    return (low + high) / 2


def inverse_erf_complement(p: float) -> float:
    """x with ``erfc(x) == p``, that is the inverse error function at 1 - p."""
    return tail_quantile(p / 2) / math.sqrt(2)


def threshold_for(sigma: float, delta_share: float, m: float, tuple_words: int, rule: str = "gaussian") -> float:
    """``m`` plus the multiple of sigma that a fresh word passes with delta_share / tuple_words.

    ``gaussian`` uses the normal quantile. ``printed`` uses the inverse error function in its
    place, as published; its tail is larger than delta allows (see ``fresh_tail``).
    """
    p = delta_share / tuple_words
    if rule == "gaussian":
        return m + sigma * tail_quantile(p)
    if rule == "printed":
        return m + sigma * inverse_erf_complement(p)
    raise ValueError(f"unknown threshold rule {rule!r}")


def fresh_tail(threshold: float, sigma: float, m: float, tuple_words: int) -> float:
    """Union bound on the chance that any fresh word of one tuple is released."""
    return min(1.0, tuple_words * normal_tail((threshold - m) / sigma))


def _checked(epsilon: float, delta: float, threshold: float, sigma: float, tail: float, budget: float, strict: bool, allow_large_epsilon: bool) -> Guarantee:
    if epsilon >= 1 and not allow_large_epsilon:
        raise ValueError(f"epsilon {epsilon:.3f} is not below 1, where the closed form is proved; pass allow_large_epsilon or use exact_split")
    if strict and tail > budget * (1 + 1e-6):
        raise ValueError(f"fresh words pass the threshold with probability {tail:.3g}, more than {budget:.3g}")
    return Guarantee(epsilon, delta, threshold, sigma, tail)


def general_bound(sigma: float, delta: float, k: float, m: float, tuple_words: int, threshold_rule: str = "gaussian", strict: bool = False, allow_large_epsilon: bool = False) -> Guarantee:
    """Any bounded contribution: half of delta for the noise, half for fresh words."""
    epsilon = k / sigma * math.sqrt(2 * math.log(2.5 / delta))
    c = threshold_for(sigma, delta / 2, m, tuple_words, threshold_rule)
    return _checked(epsilon, delta, c, sigma, fresh_tail(c, sigma, m, tuple_words), delta / 2, strict, allow_large_epsilon)


def presence_bound(sigma: float, delta: float, tuple_words: int, threshold_rule: str = "gaussian", strict: bool = False, allow_large_epsilon: bool = False) -> Guarantee:
    """One vote for each distinct word: k is the root of tuple_words, m is 1, all of delta in both parts."""
    if not 0 < delta < 1.25 * math.exp(-1.5):
        raise ValueError("delta is outside the range of this bound")
    epsilon = math.sqrt(tuple_words) / sigma * math.sqrt(2 * math.log(1.25 / delta))
    c = threshold_for(sigma, delta, 1.0, tuple_words, threshold_rule)
    return _checked(epsilon, delta, c, sigma, fresh_tail(c, sigma, 1.0, tuple_words), delta, strict, allow_large_epsilon)


def sigma_for(epsilon: float, delta: float, tuple_words: int, k: float | None = None, calibration: str = "general") -> float:
    """Noise that reaches ``epsilon`` under the chosen closed form."""
    k = math.sqrt(tuple_words) if k is None else k
    return k / epsilon * math.sqrt(2 * math.log((2.5 if calibration == "general" else 1.25) / delta))


def gaussian_delta(epsilon: float, sigma: float, k: float) -> float:
    """Exact delta of the Gaussian mechanism with sensitivity k (Balle and Wang, 2018)."""
    if k == 0:
        return 0.0
    a, b = k / (2 * sigma), epsilon * sigma / k
    return max(0.0, normal_tail(b - a) - math.exp(min(epsilon, 700)) * normal_tail(b + a))


def exact_split(sigma: float, epsilon: float, threshold: float, tuple_words: int, m: float = 1.0) -> float:
    """Delta over the worst number of fresh words: each fresh word lowers the sensitivity of the rest."""
    tail = normal_tail((threshold - m) / sigma)
    return max(gaussian_delta(epsilon, sigma, math.sqrt(tuple_words - j)) + j * tail for j in range(tuple_words + 1))


def exact_epsilon(sigma: float, delta: float, threshold: float, tuple_words: int, m: float = 1.0) -> float:
    """Least epsilon whose exact split stays within delta; infinite where none does."""
    if exact_split(sigma, 200.0, threshold, tuple_words, m) > delta:
        return math.inf
    low, high = 0.0, 200.0
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if exact_split(sigma, mid, threshold, tuple_words, m) > delta else (low, mid)
    return high


def laplace_bound(epsilon: float, delta: float, tuple_words: int, m: float = 1.0) -> tuple[float, float]:
    """(scale, threshold) of Laplace noise on presence votes, whose L1 sensitivity is tuple_words."""
    scale = tuple_words * m / epsilon
    return scale, m + scale * math.log(tuple_words / (2 * delta))
