"""From SQL text to the engine's query description, by way of Spark's analysed plan."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from ..online.answer import answer
from ..online.spec import Agg, AggregateQuery, Rejected
from ..pool import SamplePool

_QUALIFIED = re.compile(r"(?:\b\w+|`[^`]+`)\.(?=[\w`])")
#: Wrappers that may stand above or below an aggregate without changing what it computes.
_ABOVE, _BELOW = ("Sort",), ("SubqueryAlias", "View", "Project")


def _name(node) -> str:
    return node.getClass().getSimpleName()


def _plain(sql: str) -> str:
    """Expression text without qualifiers, so that it reads the sample as it read the table."""
    return _QUALIFIED.sub("", sql)


def _aggregate(expression) -> Agg:
    alias, sql = expression.name(), _plain(expression.child().sql())
    if re.fullmatch(r"count\(\s*(1|\*)\s*\)", sql):
        return Agg("count", alias)
    found = re.fullmatch(r"(sum|avg)\((.*)\)", sql, re.S)
    if not found or "DISTINCT" in sql.upper():
        raise Rejected(f"{sql} can't be rescaled from a sample")
    return Agg(found[1], alias, found[2])


def parse(spark: SparkSession, text: str) -> AggregateQuery:
    """The query of a SQL text: aliased count(*), sum and avg of whole-number expressions, one filter, grouping by columns."""
    node = spark.sql(text)._jdf.queryExecution().analyzed()
    while _name(node) in _ABOVE:
        node = node.child()
    if _name(node) != "Aggregate":
        raise Rejected("row-level queries are not answered")
    keys = [_plain(node.groupingExpressions().apply(k).sql()).strip("`") for k in range(node.groupingExpressions().size())]
    outputs = [node.aggregateExpressions().apply(k) for k in range(node.aggregateExpressions().size())]
    aggs = tuple(_aggregate(e) for e in outputs if _name(e) == "Alias")
    below, where = node.child(), "true"
    while _name(below) in ("Filter", *_BELOW):
        if _name(below) == "Filter":
            where = f"{where} AND {_plain(below.condition().sql())}"
        elif _name(below) == "SubqueryAlias":
            break  # from here on it is the table
        below = below.child()
    return AggregateQuery(aggs, where, tuple(keys))


def answer_sql(spark: SparkSession, pool: SamplePool, text: str, **how) -> DataFrame:
    """Answers a SQL text over the denormalised table from the pool: one prepared sample is used up."""
    return answer(pool, parse(spark, text), **how)
