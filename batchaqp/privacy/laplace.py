"""Noise for releases: Laplace by inverse distribution function, a discrete form, and scales under sampling."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..rng import fresh_seed, uniform01
from .amplification import base_eps


@dataclass(frozen=True)
class PrivacyBudget:
    eps: float
    gs: dict[str, float] = field(default_factory=dict)  # how much one owner's row can change each aggregate
    calibration: str = "exact"


def laplace(scale: Column | float, keys: list[Column], seed: int, stream: str = "noise") -> Column:
    u = uniform01(keys, seed, stream) - 0.5
    return -scale * F.signum(u) * F.log1p(-2 * F.abs(u))


def geometric(ratio: float, keys: list[Column], seed: int, stream: str = "noise") -> Column:
    """Two-sided geometric noise with weight ratio^|k|, for fixed-point values."""
    one, two = (F.floor(F.log(uniform01(keys, seed, f"{stream}{k}")) / F.log(F.lit(ratio))) for k in (1, 2))
    return (one - two).cast("long")


def sample_scale(gs: float, eps: float, s: int, n: int, calibration: str = "exact") -> float:
    """Scale on the sample's own value, before it is multiplied by n/s."""
    return gs / base_eps(eps, s / n, calibration)


def release(totals: DataFrame, budget: PrivacyBudget, group_by: list[str], sampled: Column | float, size: Column | float, seed: int | None = None) -> DataFrame:
    """Adds noise to each total in ``budget.gs``: on the sample's scale, then times size / sampled. Without a seed, entropy is fresh.

    ``sampled`` of ``size`` rows are in the sample: numbers, or columns where each group is a stratum, which then has a scale of its own. Totals
    share the budget evenly. alias_noise is the standard deviation of what was added, which depends on public sizes only.
    A seed makes the noise reproducible, so it protects nothing: for tests only.
    """
    seed = fresh_seed() if seed is None else seed
    keys = [F.col(g) for g in group_by] or [F.lit("all")]
    sampled, size = (F.lit(float(v)) if isinstance(v, (int, float)) else v.cast("double") for v in (sampled, size))
    each, out = budget.eps / max(1, len(budget.gs)), totals
    base = F.lit(each) * size / sampled if budget.calibration == "linear" else F.log1p(F.lit(math.expm1(each)) * size / sampled)
    for alias, gs in budget.gs.items():
        noise = laplace(F.lit(float(gs)) / base, keys, seed, alias) * size / sampled
        out = out.withColumn(alias, F.col(alias) + noise).withColumn(f"{alias}_noise", F.lit(math.sqrt(2) * gs) / base * size / sampled)
    return out
