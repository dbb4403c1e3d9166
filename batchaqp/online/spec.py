"""Aggregate queries over one denormalised table, and their review by the data owners."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..privacy.laplace import PrivacyBudget

KINDS = ("count", "sum", "avg", "ratio")
#: Aggregates that no factor brings from a sample to the table.
UNSCALABLE = ("min", "max", "distinct", "quantile")


@dataclass(frozen=True)
class Agg:
    kind: str
    alias: str
    expr: str = "1"  # whole-number SQL over the table
    over: str = "1"  # divisor of a ratio

    def __post_init__(self) -> None:
        if self.kind in UNSCALABLE:
            raise ValueError(f"{self.kind} can't be rescaled from a sample")
        if self.kind not in KINDS:
            raise ValueError(self.kind)


@dataclass(frozen=True)
class AggregateQuery:
    aggs: tuple[Agg, ...]
    where: str = "true"
    group_by: tuple[str, ...] = ()
    size: int | None = None


class Rejected(Exception):
    pass


@dataclass
class OwnerPolicy:
    """What owners allow: a budget in all, the reach of a row on each aggregate, what is spent.

    ``reach[alias]`` is how much one row can change an aggregate's sum (a count: 1); of a ratio's divisor it is ``reach["alias_over"]``. The
    divisor of an average is the number of rows, which a row changes by 1.
    """

    eps_total: float = float("inf")
    reach: dict[str, float] = field(default_factory=dict)
    spent: float = 0.0

    def review(self, query: AggregateQuery, eps: float | None = None, calibration: str = "exact") -> PrivacyBudget | None:
        """The budget of an approved query (None: released without noise); raises ``Rejected``. Nothing is spent before ``charge``.

        A query's ``eps`` is shared out evenly over the numbers that it releases: one for a count or a sum, two for a quotient.
        """
        if not query.aggs:
            raise Rejected("row-level queries are not answered")
        if eps is None:
            if self.eps_total != float("inf"):
                raise Rejected("the owners ask for a privacy budget")
            return None
        if self.spent + eps > self.eps_total:
            raise Rejected("the privacy budget is spent")
        gs: dict[str, float] = {}
        for a in query.aggs:
            gs |= {part: self.reach.get(key, 1.0 if a.kind in ("count", "avg") and key != a.alias else -1.0) for part, key in parts_of(a).items()}
        missing = [part for part, reach in gs.items() if reach < 0]
        if missing:
            raise Rejected(f"no reach is agreed for {missing}")
        return PrivacyBudget(eps, gs, calibration)

    def charge(self, budget: PrivacyBudget) -> None:
        self.spent += budget.eps


def parts_of(agg: Agg) -> dict[str, str]:
    """Names of the totals that an aggregate is made of -> the keys of their reach."""
    if agg.kind in ("count", "sum"):
        return {agg.alias: agg.alias}
    return {agg.alias: agg.alias, f"{agg.alias}_over": f"{agg.alias}_over"}


def totals_of(query: AggregateQuery) -> AggregateQuery:
    """The query that asks for these totals alone."""
    aggs: list[Agg] = []
    for a in query.aggs:
        aggs.append(Agg("count" if a.kind == "count" else "sum", a.alias, a.expr))
        if a.kind in ("avg", "ratio"):
            aggs.append(Agg("sum", f"{a.alias}_over", a.over if a.kind == "ratio" else "1"))
    return AggregateQuery(tuple(aggs), query.where, query.group_by, query.size)


def grouping_of(df: DataFrame) -> list[str]:
    """Grouping columns of an analysed SQL query; raises ``Rejected`` where it isn't an aggregate."""
    plan = df._jdf.queryExecution().analyzed()
    while plan.getClass().getSimpleName() != "Aggregate":
        if plan.children().size() != 1 or plan.getClass().getSimpleName() not in ("Sort", "GlobalLimit", "LocalLimit", "Filter", "Project", "SubqueryAlias"):
            raise Rejected("row-level queries are not answered")
        plan = plan.children().head()
    keys = plan.groupingExpressions()
    return [keys.apply(k).sql().split(".")[-1].strip("`") for k in range(keys.size())]
