"""What sampling does to a privacy budget, and the base budget that a target needs."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def amplified(kind: str, eps: float, n: int, s: int, form: str = "laplace_group") -> tuple[float, float]:
    """(eps', delta') of a base mechanism with ``eps`` on a sample of s out of n.

    ``shuffle``: no amplification. ``without``: pure. ``stratified``: as without, with n and s those of the stratum. ``with``: a row may be
    drawn more than once, which costs a delta. ``form`` picks how the loss of k copies is bounded: ``printed`` or ``laplace_group``;
    the larger of both is safe.
    """
    if kind == "shuffle":
        return eps, 0.0
    if kind in ("without", "stratified"):
        return math.log1p(s / n * math.expm1(eps)), 0.0
    if kind != "with":
        raise ValueError(kind)
    rate = -math.expm1(s * math.log1p(-1.0 / n)) if n > 1 else 1.0
    delta = 0.0
    for k in range(2, s + 1):
        log_share = math.lgamma(s + 1) - math.lgamma(k + 1) - math.lgamma(s - k + 1) - k * math.log(n) + (s - k) * (math.log1p(-1.0 / n) if n > 1 else 0.0)
        loss = eps / 2 - eps / (2 * k) if form == "printed" else -math.expm1(-(k - 1) * eps / 2)
        term = math.exp(log_share) * loss
        delta += term
        if k > s / n + 10 and term < 1e-18:
            break
    return math.log1p(rate * math.expm1(eps)), delta


def safe_delta(eps: float, n: int, s: int) -> float:
    return max(amplified("with", eps, n, s, form)[1] for form in ("printed", "laplace_group"))


def base_eps(target: float, rate: float, calibration: str = "exact") -> float:
    """Budget of the base mechanism so that sampling at ``rate`` brings it to ``target``. ``linear`` is right for small budgets only."""
    if calibration == "linear":
        return target / rate
    if calibration != "exact":
        raise ValueError(calibration)
    return math.log1p(math.expm1(target) / rate)


def effective_eps(target: float, rate: float, calibration: str) -> float:
    """What a release really spends."""
    return math.log1p(rate * math.expm1(base_eps(target, rate, calibration)))


def amplified_column(eps: Column | float, sampled: Column, size: Column) -> Column:
    """The without-replacement rule per row, as for the strata of an allocation."""
    eps = F.lit(eps) if isinstance(eps, float) else eps
    return F.log1p(sampled / size * F.expm1(eps))
