"""Privacy of clipped and noised gradient steps: Renyi accounting of the subsampled Gaussian.

Each step takes each example with probability batch / n and adds noise ``sigma`` times
the clip norm. With noise added in each of P shards and T passes before an update, the
multiplier that counts is sigma times the root of P*T (``effective_sigma``).
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import lru_cache

#: Integer orders that the bound is minimised over.
ORDERS = (*range(2, 64), 128, 256, 512)
#: With orders between them, which lower epsilon a little where few orders are small.
FINE_ORDERS = (*(1 + x / 10 for x in range(1, 100)), *ORDERS[9:])


def effective_sigma(sigma: float, shards: int, passes: int = 1) -> float:
    return sigma * math.sqrt(shards * passes)


def _log_erfc(x: float) -> float:
    """Logarithm of erfc, by its leading terms where erfc itself is too small for a float."""
    return math.log(math.erfc(x)) if x < 25 else -x * x - math.log(x * math.sqrt(math.pi)) + math.log1p(-0.5 / x**2 + 0.75 / x**4)


def _renyi_between(q: float, sigma: float, order: float) -> float:
    """At an order between integers: the mixture's density ratio is expanded on both sides of where its two parts are equal."""
    z = sigma**2 * math.log(1 / q - 1) + 0.5
    total, choose, sign, i = -math.inf, 0.0, 1, 0
    plus, minus = -math.inf, -math.inf
    while True:
        j = order - i
        left = choose + i * math.log(q) + j * math.log1p(-q) + (i * i - i) / (2 * sigma**2) + _log_erfc((i - z) / (math.sqrt(2) * sigma)) - math.log(2)
        right = choose + j * math.log(q) + i * math.log1p(-q) + (j * j - j) / (2 * sigma**2) + _log_erfc((z - j) / (math.sqrt(2) * sigma)) - math.log(2)
        term = max(left, right) + math.log1p(math.exp(-abs(left - right)))
        if sign > 0:
            plus = max(plus, term) + math.log1p(math.exp(-abs(plus - term))) if plus > -math.inf else term
        else:
            minus = max(minus, term) + math.log1p(math.exp(-abs(minus - term))) if minus > -math.inf else term
        total = plus if minus == -math.inf else plus + math.log1p(-math.exp(min(minus - plus, -1e-16)))
        if i > order and term < total - 30:
            return total / (order - 1)
        # the next generalised binomial coefficient and its sign
        choose += math.log(abs(order - i)) - math.log(i + 1)
        sign, i = (-sign if order < i else sign), i + 1


@lru_cache(1 << 16)
def renyi(q: float, sigma: float, order: float) -> float:
    """Renyi divergence bound of one step (Mironov et al., 2019)."""
    if q <= 0:
        return 0.0
    if sigma <= 0:
        return math.inf
    if q >= 1:
        return order / (2 * sigma**2)
    if order != int(order):
        return _renyi_between(q, sigma, order)
    order = int(order)
    terms = [
        math.lgamma(order + 1) - math.lgamma(i + 1) - math.lgamma(order - i + 1) + i * math.log(q) + (order - i) * math.log1p(-q) + (i * i - i) / (2 * sigma**2)
        for i in range(order + 1)
    ]
    top = max(terms)
    return (top + math.log(sum(math.exp(t - top) for t in terms))) / (order - 1)


def rdp_epsilon(n: int, batch: float, sigma: float, steps: float, delta: float, conversion: str = "classic", orders: Sequence[float] = ORDERS) -> float:
    """Epsilon after ``steps`` updates; ``tight`` uses the improved conversion from Renyi bounds."""
    q, best = batch / n, math.inf
    for a in orders:
        total = steps * renyi(q, sigma, a)
        if conversion == "classic":
            eps = total + math.log(1 / delta) / (a - 1)
        elif conversion == "tight":
            eps = total + math.log1p(-1 / a) - (math.log(delta) + math.log(a)) / (a - 1)
        else:
            raise ValueError(f"unknown conversion {conversion!r}")
        best = min(best, eps)
    return max(0.0, best)


def check_delta(n: int, delta: float) -> bool:
    """Delta should stay below one over the number of examples."""
    return 0 < delta < 1 / n


def _bisect(f, low: float, high: float, target: float, rounds: int = 60) -> float:
    """Where the decreasing ``f`` meets ``target``."""
    for _ in range(rounds):
        mid = math.sqrt(low * high)
        low, high = (mid, high) if f(mid) > target else (low, mid)
    return high


def sigma_for(epsilon: float, n: int, batch: float, steps: float, delta: float, conversion: str = "classic") -> float:
    return _bisect(lambda s: rdp_epsilon(n, batch, s, steps, delta, conversion), 0.2, 1000.0, epsilon)


def steps_for(epsilon: float, n: int, batch: float, sigma: float, delta: float, conversion: str = "classic") -> int:
    """Most updates that stay within epsilon; 0 if one is too many."""
    low, high = 0, 1
    while rdp_epsilon(n, batch, sigma, high, delta, conversion) <= epsilon and high < 1 << 40:
        low, high = high, high * 2
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (mid, high) if rdp_epsilon(n, batch, sigma, mid, delta, conversion) <= epsilon else (low, mid)
    return low


def compare_sharding(n: int, batch: float, sigma: float, shards: int, passes: int, steps: float, delta: float) -> dict[str, float]:
    """Epsilon as it is, and as it looks if the shards' own noise is overlooked."""
    return {"effective": rdp_epsilon(n, batch, effective_sigma(sigma, shards, passes), steps, delta), "ignoring_shards": rdp_epsilon(n, batch, sigma, steps, delta)}


def sqrt_batch_sigma(base: float, batch: float, base_batch: float) -> float:
    """Noise in proportion to the root of the batch."""
    return base * math.sqrt(batch / base_batch)
