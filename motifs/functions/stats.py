"""Thresholds in exact arithmetic and the binomial model of what other partitions count."""

from __future__ import annotations

from collections import Counter
from collections.abc import Sequence
from fractions import Fraction
from math import ceil, exp, lgamma, log


def min_count(theta: str, n: int) -> int:
    """Least number of graphs out of n that reaches the share theta (a decimal string), at least one."""
    return max(1, ceil(Fraction(theta) * n))


def cap(theta: str, n: int) -> int:
    """Most graphs of a partition of n that a pattern can have without being frequent there."""
    return max(0, ceil(Fraction(theta) * n) - 1)


def binom_pmf(n: int, p: float, k: int) -> float:
    if not 0 <= k <= n:
        return 0.0
    if p <= 0 or p >= 1:
        return float(k == (0 if p <= 0 else n))
    return exp(lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1) + k * log(p) + (n - k) * log(1 - p))


def binom_tail(n: int, p: float, k: int) -> float:
    """P(X >= k) for X ~ Bin(n, p), summed from the side that is short."""
    if k <= 0:
        return 1.0
    if p <= 0 or k > n:
        return 0.0
    if p >= 1:
        return 1.0
    if k <= n * p:
        return max(0.0, 1.0 - _side(n, p, k - 1, -1))
    return min(1.0, _side(n, p, k, 1))


def _side(n: int, p: float, k: int, step: int) -> float:
    term = total = binom_pmf(n, p, k)
    odds = p / (1 - p)
    while 0 <= k + step <= n:
        term *= (n - k) / (k + 1) * odds if step > 0 else k / (n - k + 1) / odds
        k += step
        total += term
        if term <= total * 1e-18:
            break
    return total


def win_elsewhere_bound(count: int, i: int, sizes: list[int], theta: str) -> float:
    """Bound on the chance that a pattern with this count in partition i is frequent in some other one (may exceed 1)."""
    p = count / sizes[i] if sizes[i] else 0.0
    others = Counter(sizes)
    others[sizes[i]] -= 1
    return sum(times * binom_tail(n, p, min_count(theta, n)) for n, times in others.items() if times and n)


def reports(count: int, i: int, sizes: list[int], theta: str, rho: str) -> bool:
    """Whether a pattern that is not frequent in partition i is reported with its count: the capped bound exceeds rho."""
    if Fraction(rho) == 0:
        return count >= 1
    if _far_below(count, i, sizes, theta, float(Fraction(rho))):
        return False
    return min(1.0, win_elsewhere_bound(count, i, sizes, theta)) > float(Fraction(rho))


def _far_below(count: int, i: int, sizes: list[int], theta: str, rho: float) -> bool:
    """Whether the large-deviation bound of every tail, exp(-n KL(theta, p)), already sums to less than half of rho."""
    p, share, least = count / sizes[i] if sizes[i] else 0.0, float(Fraction(theta)), min((n for n in sizes if n), default=0)
    if not 0 < p < share < 1:
        return False
    apart = share * log(share / p) + (1 - share) * log((1 - share) / (1 - p))
    return len(sizes) * exp(-least * apart) < rho / 2


def report_floor(i: int, sizes: list[int], theta: str, rho: str) -> int:
    """Least count that partition i reports, by binary search: the bound grows with the count."""
    local = min_count(theta, sizes[i])
    if Fraction(rho) == 0:
        return 1
    lo, hi = 1, local
    while lo < hi:
        mid = (lo + hi) // 2
        if reports(mid, i, sizes, theta, rho):
            hi = mid
        else:
            lo = mid + 1
    return lo


def direct_floor(i: int, sizes: list[int], theta: str, rho: str) -> int:
    """The same floor without a search: the chance is evaluated for one count after the other, as for a loser met on the way."""
    return next((f for f in range(1, min_count(theta, sizes[i])) if reports(f, i, sizes, theta, rho)), min_count(theta, sizes[i]))


def direct_floors(i: int, sizes: list[int], theta: str, rhos: Sequence[str]) -> list[int]:
    """direct_floor for several thresholds at once: the bound of a count is evaluated once for all of them."""
    local = min_count(theta, sizes[i])
    out = [1 if Fraction(rho) == 0 else local for rho in rhos]
    waiting = {j: float(Fraction(rho)) for j, rho in enumerate(rhos) if Fraction(rho) != 0 and Fraction(rho) < 1}
    for f in range(1, local):
        if not waiting:
            break
        bound = min(1.0, win_elsewhere_bound(f, i, sizes, theta))
        for j in [j for j, rho in waiting.items() if bound > rho]:
            out[j] = f
            del waiting[j]
    return out


def floors(sizes: list[int], theta: str, rho: str, rule: str = "search") -> list[int]:
    """Floors of all partitions by binary search or, rule "direct", count by count; equal sizes are done once."""
    find = {"search": report_floor, "direct": direct_floor}[rule]
    once: dict[int, int] = {}
    return [once.setdefault(n, find(i, sizes, theta, rho)) if n not in once else once[n] for i, n in enumerate(sizes)]
