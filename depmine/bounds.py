"""How far an estimate from a sample of agree sets can be off."""

from __future__ import annotations

import math


def _log_binomial(n: int, i: int, p: float) -> float:
    if p in (0.0, 1.0):
        return 0.0 if i == (0 if p == 0.0 else n) else -math.inf
    return math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p)


def bound(n: int, e: float, eps: float) -> float:
    """Probability that the share of hits in n draws lies within eps of the true share e."""
    low, high = max(0, math.ceil(n * (e - eps) - 1e-9)), min(n, math.floor(n * (e + eps) + 1e-9))
    return min(1.0, sum(math.exp(_log_binomial(n, i, e)) for i in range(low, high + 1)))


def bound_focused(n: int, e: float, eps: float, focus_share: float) -> float:
    """The same for a sample focused on a share of all pairs: its estimate is that share times the hits, so both scale."""
    if focus_share <= 0:
        return 1.0
    return bound(n, min(1.0, e / focus_share), eps / focus_share)


def stderr(e: float, n: int, focus_share: float = 1.0) -> float:
    """Standard deviation of the estimate."""
    p = min(1.0, e / focus_share) if focus_share else 0.0
    return focus_share * math.sqrt(p * (1 - p) / n) if n else math.inf
