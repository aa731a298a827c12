"""The guarantees as functions of numbers."""

from __future__ import annotations

import itertools
import math
from collections.abc import Sequence

#: VC dimension of one-dimensional ranges [tau, 1].
VC_RANGES = 2


def kmv_rel_error(r: int, delta: float, form: str = "chebyshev") -> float:
    """Relative error of the distinct size from the r smallest hashes, at confidence 1 - delta."""
    if r <= 2:
        return math.inf
    spread = 1 / math.sqrt(r - 2)
    if form == "chebyshev":
        return spread / math.sqrt(delta)
    from statistics import NormalDist

    return spread * NormalDist().inv_cdf(1 - delta / 2)


def sample_order(eps: float, delta: float) -> float:
    """Order of the sample size for an eps-approximate answer: ln(1 / (eps^2 delta)) / eps^2."""
    return math.log(1 / (eps * eps * delta)) / (eps * eps)


def sample_size(eps: float, delta: float, v: int = VC_RANGES) -> int:
    """A size that is enough for an eps-approximation with probability 1 - delta, whatever the input's size."""
    return math.ceil(16 / eps**2 * (v * math.log(16 * v / eps**2) + math.log(4 / delta)))


def rate_for(eps: float, delta: float, union: int, v: int = VC_RANGES) -> float:
    """The sampling rate that gives a union of this size a large enough sample."""
    return min(1.0, sample_size(eps, delta, v) / union) if union else 1.0


def shattered(points: Sequence[float], cuts: Sequence[tuple[float, float]]) -> bool:
    """Whether intervals pick every subset of the points."""
    picked = {tuple(lo <= p <= hi for p in points) for lo, hi in cuts}
    return all(s in picked for s in itertools.product((False, True), repeat=len(points)))


def eps_of_sample(full: Sequence[float], sample: Sequence[float]) -> float:
    """The greatest gap, over all thresholds, between the shares of scores that reach it."""
    if not full or not sample:
        return 1.0
    a, b = sorted(full), sorted(sample)
    import bisect

    share = lambda x, t: (len(x) - bisect.bisect_left(x, t)) / len(x)
    return max(abs(share(a, t) - share(b, t)) for t in {*a, *b})


def interval(answers: float, d: float, eps: float, eps1: float = 0.0) -> tuple[float, float]:
    """Where the estimate lies: within eps of the share of the union, times the error eps1 of its distinct size."""
    lo, hi = (answers - eps * d) * (1 - eps1), (answers + eps * d) * (1 + eps1)
    return max(0.0, lo), hi


def expected_rel_error(rate: float, answers: float) -> float:
    """Mean relative error that binomial sampling of `answers` ids alone gives."""
    return 0.8 * math.sqrt((1 - rate) / (rate * answers)) if answers else math.inf
