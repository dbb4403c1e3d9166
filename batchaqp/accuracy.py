"""Accuracy measures: theoretical error, observed error, intervals, coverage, independence."""

from __future__ import annotations

import math
from collections.abc import Sequence
from itertools import combinations
from statistics import NormalDist

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sampling_error(kind: str, n: int, s: int) -> float:
    """Normalised standard error of a mean: 1/sqrt(s), less the share already seen for samples without repeats."""
    plain = 1 / math.sqrt(s)
    return plain if kind == "with" else plain * math.sqrt((n - s) / n)


def relative_error(estimate: float, exact: float) -> float:
    return abs(estimate - exact) / abs(exact) if exact else float(estimate != exact)


def rmse(estimates: Sequence[float], exact: float) -> float:
    return math.sqrt(sum((e - exact) ** 2 for e in estimates) / len(estimates))


def log_slope(sizes: Sequence[float], errors: Sequence[float]) -> float:
    """Slope of log error over log size: about -1/2 where errors fall as theory says."""
    x, y = [math.log(v) for v in sizes], [math.log(v) for v in errors]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)


def z_value(level: float) -> float:
    return NormalDist().inv_cdf(0.5 + level / 2)


def coverage(intervals: Sequence[tuple[float, float]], exact: float) -> float:
    return sum(lo <= exact <= hi for lo, hi in intervals) / len(intervals)


def overlaps(batch: DataFrame) -> DataFrame:
    """(a, b, shared): rows that two samples have in common, for pairs with any. For small batches."""
    x, y = batch.select(F.col("sid").alias("a"), "eid"), batch.select(F.col("sid").alias("b"), "eid")
    return x.join(y, "eid").where("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))


def expected_overlap(n: int, s: int) -> float:
    """Of two independent samples without repeats."""
    return s * s / n


def group_coverage(sample: DataFrame, groups: DataFrame, keys: list[str]) -> float:
    """Share of ``groups`` that the sample has a row of."""
    total = groups.select(*keys).distinct().count()
    return sample.select(*keys).distinct().join(groups.select(*keys).distinct(), keys).count() / total if total else 1.0


def noise_stddev(scale: float, factor: float) -> float:
    """Of Laplace noise with ``scale`` on the sample's value, in the answer."""
    return math.sqrt(2) * scale * factor


def subset_distance(counts: Sequence[int], n: int, s: int) -> float:
    """Statistical distance of observed subset frequencies from all subsets alike."""
    total, subsets = sum(counts), math.comb(n, s)
    return 0.5 * (sum(abs(c / total - 1 / subsets) for c in counts) + (subsets - len(counts)) / subsets)


def all_subsets(n: int, s: int) -> list[tuple[int, ...]]:
    return list(combinations(range(1, n + 1), s))
