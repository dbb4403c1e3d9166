"""Answers: review, claim a sample, aggregate it, rescale, add noise."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..pool import Drained, SampleHandle, SamplePool
from ..privacy.amplification import effective_eps
from ..privacy.laplace import PrivacyBudget, release
from ..sampling.batches import trimmed
from .estimate import estimate
from .spec import AggregateQuery, OwnerPolicy, Rejected, totals_of


def choose_sample(pool: SamplePool, query: AggregateQuery) -> SampleHandle:
    """A stratified sample of the query's grouping where the pool has one, else one without replacement, cut to the size asked for."""
    if query.group_by:
        try:
            return pool.claim("stratified", tuple(query.group_by), query.size)
        except Drained:
            pass
    handle = pool.claim("without", (), query.size)
    if query.size is not None and query.size < handle.rows:
        handle.df, handle.rows = trimmed(handle.df, query.size, handle.seed), query.size
    return handle


def estimated(handle: SampleHandle, query: AggregateQuery, level: float = 0.95, bounds: bool = True) -> DataFrame:
    """The claimed sample's answer, scaled by stratum or as a whole."""
    if handle.kind == "stratified":
        return estimate(handle.df, query, "d", "k", ("j", "d", "k"), level, bounds=bounds)
    return estimate(handle.df, query, handle.n, handle.rows, (), level, replaced=handle.kind == "with", bounds=bounds)


def private_answer(handle: SampleHandle, query: AggregateQuery, budget: PrivacyBudget, seed: int | None = None) -> DataFrame:
    """Group keys, each aggregate from noisy totals alone, and the noise's standard deviation of each total.

    Nothing exact of the sample goes out: no bounds, no counts of rows; quotients are taken of noisy totals. Groups are those of the
    stratified batch, which are public, each with its own rate; one that the filter empties is a noisy zero.
    """
    if handle.dependent:
        raise Rejected("slices of a shuffle amplify no privacy")
    if query.group_by and handle.kind != "stratified":
        raise Rejected("groups are released as strata only: which others occur in a sample is private")
    keys, totals = list(query.group_by), estimated(handle, totals_of(query), bounds=False).drop("_rows")
    if keys:
        strata = handle.alloc.select(*[F.col(g).alias(f"__{g}") for g in keys], F.col("k").alias("__k"), F.col("d").alias("__d"))
        same = reduce(lambda x, y: x & y, [F.col(g).eqNullSafe(F.col(f"__{g}")) for g in keys])
        values = [F.coalesce(F.col(c), F.lit(0.0)).alias(c) for c in totals.columns if c not in keys]
        totals = strata.join(totals, same, "left").select(*[F.col(f"__{g}").alias(g) for g in keys], *values, "__k", "__d")
        noisy = release(totals, budget, keys, F.col("__k"), F.col("__d"), seed)
    else:
        noisy = release(totals, budget, keys, handle.rows, handle.n, seed)
    shown = []
    for a in query.aggs:
        over = f"{a.alias}_over"
        shown.append(F.col(a.alias) if a.kind in ("count", "sum") else F.when(F.col(over) > 0, F.col(a.alias) / F.col(over)).alias(a.alias))
    return noisy.select(*keys, *shown, *[f"{c}_noise" for c in budget.gs])


def answer(pool: SamplePool, query: AggregateQuery, policy: OwnerPolicy | None = None, eps: float | None = None, seed: int | None = None) -> DataFrame:
    """Group keys, each aggregate, and how it came about; with error bounds or, under a budget, noise. One sample is used up."""
    policy = policy or OwnerPolicy()
    budget = policy.review(query, eps)
    handle = choose_sample(pool, query)
    about = {"_kind": F.lit(handle.kind), "_sample_rows": F.lit(handle.rows), "_n": F.lit(handle.n)}
    if budget is None:
        return estimated(handle, query).withColumns(about)
    out = private_answer(handle, query, budget, seed)
    policy.charge(budget)
    rates = [handle.rows / handle.n]
    if handle.kind == "stratified":
        rates = list(handle.alloc.agg(F.min(F.col("k") / F.col("d")), F.max(F.col("k") / F.col("d"))).first())
    # by composition over the totals, for the row of any stratum
    each = budget.eps / len(budget.gs)
    return out.withColumns(about | {"_effective_eps": F.lit(len(budget.gs) * max(effective_eps(each, r, budget.calibration) for r in rates))})
