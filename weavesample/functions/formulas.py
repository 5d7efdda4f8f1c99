"""Closed forms: expected work, its variance, and what merges of local samples can reach."""

from __future__ import annotations

import math
from collections.abc import Sequence


def expected_insertions(n: int, total: float) -> float:
    """n(1 + ln(N/n)); the whole input where it is no larger than the sample."""
    return float(total) if total <= n else n * (1 + math.log(total / n))


def exact_insertions(n: int, total: int) -> float:
    """n + n(H_N - H_n), the mean without approximation."""
    return float(total) if total <= n else n + n * (_harmonic(total) - _harmonic(n))


def insertion_variance(n: int, total: int) -> float:
    """Sum over i of (n/i)(1 - n/i) for the positions after the fill."""
    if total <= n:
        return 0.0
    if total - n <= 100_000:
        return sum(n / i * (1 - n / i) for i in range(n + 1, total + 1))
    return n * (_harmonic(total) - _harmonic(n)) - n * n * (1 / n - 1 / total)


def _harmonic(x: int) -> float:
    if x < 100:
        return sum(1 / i for i in range(1, x + 1))
    return math.log(x) + 0.5772156649015329 + 1 / (2 * x) - 1 / (12 * x * x)


def expected_handouts(n: int, total: float, threads: int) -> float:
    """Gaps taken and given back: one per insertion and two per thread."""
    return expected_insertions(n, total) + 2 * threads


def gaps_needed(n: int, total: int) -> int:
    """So many gaps suffice but with odds of about one in 10**15."""
    return 0 if total <= n else math.ceil(n * math.log(total / n) + 8 * math.sqrt(n * math.log(total / n) + 1) + 32)


def gaps_needed_from(n: int, first: int, total: int) -> int:
    """The same for positions first..total-1 of a longer stream."""
    mean = 0.0 if total <= first else n * math.log(total / max(n, first))
    return 0 if total <= first else math.ceil(mean + 8 * math.sqrt(mean + 1) + 32)


def _ln_falling(a: int, b: int) -> float:
    """ln(a! / (a - b)!). The difference of Stirling's series, term by term, where that of two large numbers would lose
    digits."""
    c = a - b
    if c < 1_000:
        return math.lgamma(a + 1) - math.lgamma(c + 1)
    return b * math.log(a) - b - (c + 0.5) * math.log1p(-b / a) + (1 / a - 1 / c) / 12 - (1 / a**3 - 1 / c**3) / 360


def _ln_choose(a: int, b: int) -> float:
    return _ln_falling(a, min(b, a - b)) - math.lgamma(min(b, a - b) + 1) if 0 <= b <= a else -math.inf


def feasible_share(m: int, totals: Sequence[int], sizes: Sequence[int]) -> float:
    """Odds that a uniform sample of m from the union takes no more from any part than its local sample holds."""
    if m > sum(totals):
        return 0.0
    ways = {0: 0.0}
    for i, (total, size) in enumerate(zip(totals, sizes, strict=True)):
        last = i == len(totals) - 1
        new: dict[int, float] = {}
        for have, ln in ways.items():
            top = min(size, total, m - have)
            for take in range(m - have if last else 0, top + 1):
                x = ln + _ln_choose(total, take)
                old = new.get(have + take, -math.inf)
                hi, lo = max(old, x), min(old, x)
                new[have + take] = hi if lo == -math.inf else hi + math.log1p(math.exp(lo - hi))
        ways = new
    return math.exp(ways[m] - _ln_choose(sum(totals), m)) if m in ways else 0.0


def strictly_uniform_size(totals: Sequence[int], sizes: Sequence[int]) -> int:
    """Largest m for which every allocation can be served."""
    held = [size for total, size in zip(totals, sizes, strict=True) if total > size]
    return min([sum(totals), *held])


def attainable_size(totals: Sequence[int], sizes: Sequence[int]) -> int:
    """Largest m that any allocation can reach."""
    return sum(min(t, s) for t, s in zip(totals, sizes, strict=True))


def bounded_size(totals: Sequence[int], sizes: Sequence[int], threshold: float) -> int:
    """Largest m whose odds of an allocation that cannot be served stay within the threshold."""
    lo, hi = strictly_uniform_size(totals, sizes), attainable_size(totals, sizes)
    while lo < hi:
        mid = (lo + hi + 1) // 2
        if 1 - feasible_share(mid, totals, sizes) <= threshold:
            lo = mid
        else:
            hi = mid - 1
    return lo


def hypergeometric_draw(u: float, total: int, marked: int, draws: int) -> int:
    """Inverse of the distribution function at u: marked items among draws without replacement."""
    lo, hi = max(0, draws - (total - marked)), min(draws, marked)
    x = lo
    p = math.exp(_ln_choose(marked, x) + _ln_choose(total - marked, draws - x) - _ln_choose(total, draws))
    below = p
    while below < u and x < hi:
        p *= (marked - x) * (draws - x) / ((x + 1) * (total - marked - draws + x + 1))
        x += 1
        below += p
    return x


def overhead(with_s: float, without_s: float) -> float:
    return (with_s - without_s) / without_s


def efficiency(rate: float, threads: int, single_rate: float) -> float:
    return rate / (threads * single_rate)
