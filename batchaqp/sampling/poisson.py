"""Baseline: a Poisson sample made anew for each query by a scan of all rows."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..primitives.movement import compact
from ..rng import uniform01


def sample(table: DataFrame, rate: float, seed: int, cap: int | None = None, keys: tuple[str, ...] = ("eid",)) -> DataFrame:
    """Each row with probability ``rate``; the size is random. With ``cap`` the kept rows move first and that many places are shown.

    ``keys`` name a row; no numbering is needed, so without ``cap`` this is a filter on the scan.
    """
    marked = table.withColumn("is_real", uniform01([F.col(k) for k in keys], seed, "poisson") < rate)
    return marked.where("is_real").drop("is_real") if cap is None else compact(marked, list(keys), "is_real", cap)


def stratified(table: DataFrame, gid: list[str], rates: DataFrame, seed: int) -> DataFrame:
    """A rate for each stratum (gid..., rate): reveals how many strata there are and about how large they are."""
    given = rates.select(*[F.col(g).alias(f"__{g}") for g in gid], F.col("rate").alias("__rate"))
    same = reduce(lambda x, y: x & y, [F.col(g).eqNullSafe(F.col(f"__{g}")) for g in gid])  # null is a stratum like any other
    return table.join(given, same).where(uniform01([F.col("eid")], seed, "poisson") < F.col("__rate")).select(*table.columns)
