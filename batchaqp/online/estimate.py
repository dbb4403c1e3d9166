"""Estimates from a sample: rescaled totals, ratios, standard errors and intervals, from one pass of partial sums.

Rows outside the filter count as zero, so filters after sampling keep totals unbiased. Inputs are whole numbers and their sums exact; the
only roundings are the last few operations on each group.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame

from ..accuracy import z_value
from .spec import Agg, AggregateQuery

_WIDE, _LINE = "DECIMAL(38,0)", "DECIMAL(19,0)"


def _inputs(a: Agg) -> tuple[str, str]:
    """SQL of what an aggregate sums up, and of its divisor: whole numbers."""
    return f"CAST(({a.expr}) AS BIGINT)", f"CAST(({a.over if a.kind == 'ratio' else '1'}) AS BIGINT)"


def _grouped(keys: list[str]) -> str:
    return f" GROUP BY {', '.join(keys)}" if keys else ""


def _safe(sql: str) -> str:
    """Braces mean tables in ``spark.sql``."""
    return sql.replace("{", "{{").replace("}", "}}")


def _moments(query: AggregateQuery, by: list[str], squares: bool) -> str:
    """SQL over {rows}: per group and stratum, counts, sums and, with ``squares``, products of each aggregate's inputs."""
    keys = [f"`{k}`" for k in (*query.group_by, *by)]
    sums = ["count(1) AS __n"]
    for k, a in enumerate(query.aggs):
        y, x = (f"CAST({v} AS {_LINE})" for v in _inputs(a))
        sums += [f"sum({y}) AS y{k}", f"sum({x}) AS x{k}"]
        if squares:
            sums += [f"sum(CAST({p} * {q} AS {_WIDE})) AS {n}{k}" for n, p, q in (("yy", y, y), ("xy", x, y), ("xx", x, x))]
    return f"SELECT {_safe(', '.join([*keys, *sums]))} FROM {{rows}} WHERE {_safe(query.where)}{_grouped(keys)}"


def estimate(rows: DataFrame, query: AggregateQuery, size: Column | str | float, taken: Column | str | float, by: tuple[str, ...] = (), level: float = 0.95, replaced: bool = False, bounds: bool = True) -> DataFrame:
    """The query's answer scaled from ``rows`` of one sample.

    ``by`` are columns that name a row's stratum; ``size`` and ``taken`` are the stratum's rows and how many of them the sample has (columns
    of ``by`` or their names, or numbers for a sample of the whole table). Adds alias_stderr, alias_lo and alias_hi; group sizes in the
    sample as _rows. The rows are read once: a stratum's variance of y - r x is a polynomial in the ratio r, and its coefficients add up over
    strata. Null is a group like any other. The plan is one SQL text, as columns put together one by one take longer than the run.
    """
    names = {}
    for name, value in (("__size", size), ("__taken", taken)):
        if isinstance(value, Column):
            rows, names[name] = rows.withColumn(name, value), name
        else:
            names[name] = f"`{value}`" if isinstance(value, str) else f"{float(value)!r}D"
    strata = [*by, *(n for n in names.values() if n.startswith("__"))]
    n, t = (f"CAST({v} AS DOUBLE)" for v in names.values())
    factor = f"({n} / {t})"
    # of a stratum's total estimate: size^2 (1 - taken/size) S^2 / taken; one row taken of more shows no spread
    share = "1D" if replaced else f"greatest(0D, 1D - {t} / {n})"
    weight = f"({n} * {n} * {share} / ({t} * greatest({t} - 1D, 1D)))"
    sums, values, errors, shown = ["sum(__n) AS _rows"], [], [], []
    z, keys = z_value(level), [f"`{k}`" for k in query.group_by]
    for k, a in enumerate(query.aggs):
        y, x, yy, xy, xx = (f"CAST({m}{k} AS DOUBLE)" for m in ("y", "x", "yy", "xy", "xx"))
        sums += [f"coalesce(sum({y} * {factor}), 0D) AS ty{k}", f"coalesce(sum({x} * {factor}), 0D) AS tx{k}"]
        value = {"sum": f"ty{k}", "count": f"tx{k}"}.get(a.kind, f"CASE WHEN tx{k} <> 0 THEN ty{k} / tx{k} END")
        values.append(f"{value} AS r{k}")
        shown.append(f"r{k} AS `{a.alias}`")
        if bounds:
            coefficients = (f"{yy} - {y} * {y} / {t}", f"-2 * ({xy} - {x} * {y} / {t})", f"{xx} - {x} * {x} / {t}")
            sums += [f"sum({weight} * ({c})) AS v{k}_{m}" for m, c in enumerate(coefficients)]
            spread = {"sum": f"v{k}_0", "count": f"v{k}_2"}.get(a.kind, f"(v{k}_0 + r{k} * v{k}_1 + r{k} * r{k} * v{k}_2) / (tx{k} * tx{k})")
            errors.append(f"sqrt(greatest({spread}, 0D)) AS e{k}")
            shown += [f"e{k} AS `{a.alias}_stderr`", f"r{k} - {z!r}D * e{k} AS `{a.alias}_lo`", f"r{k} + {z!r}D * e{k} AS `{a.alias}_hi`"]
    parts = _moments(query, strata, bounds)
    totals = f"SELECT {', '.join([*keys, *sums])} FROM ({parts}){_grouped(keys)}"
    rated = f"SELECT *, {', '.join(values)} FROM ({totals})"
    spread_out = f"SELECT *, {', '.join(errors)} FROM ({rated})" if errors else rated
    return rows.sparkSession.sql(f"SELECT {', '.join([*keys, *shown, '_rows'])} FROM ({spread_out})", rows=rows)


def exact(rows: DataFrame, query: AggregateQuery) -> DataFrame:
    """The same query over all rows."""
    outs, keys = [], [f"`{k}`" for k in query.group_by]
    for a in query.aggs:
        y, x = _inputs(a)
        value = {"sum": f"sum({y})", "count": "count(1)"}.get(a.kind, f"CAST(sum({y}) AS DOUBLE) / CAST(sum({x}) AS DOUBLE)")
        outs.append(f"{value} AS `{a.alias}`")
    return rows.sparkSession.sql(f"SELECT {_safe(', '.join([*keys, *outs]))} FROM {{rows}} WHERE {_safe(query.where)}{_grouped(keys)}", rows=rows)
