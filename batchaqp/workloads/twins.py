"""DuckDB building blocks of the oracles."""

from __future__ import annotations

from ..rng import draw_sql
from ..tables import LINE_ORDER

_FIXED = """l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_quantity, l_shipdate,
 round(l_quantity)::BIGINT AS qty, round(l_extendedprice * 100)::BIGINT AS price_cents, round(l_discount * 100)::BIGINT AS disc_pct,
 round(l_tax * 100)::BIGINT AS tax_pct, l_returnflag AS returnflag, l_linestatus AS linestatus"""


def lines(order: str = ", ".join(LINE_ORDER)) -> str:
    """CTE l: lineitem in fixed point with eid."""
    return f"l AS (SELECT row_number() OVER (ORDER BY {order})::BIGINT AS eid, {_FIXED} FROM lineitem)"


FLAT_FROM = """lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation cn ON cn.n_nationkey = c_nationkey
 JOIN region ON r_regionkey = cn.n_regionkey JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey
 JOIN nation sn ON sn.n_nationkey = s_nationkey"""


def flat(first: str = "") -> str:
    """CTE f: the denormalised table with eid, numbered by ``first`` columns and then the total order."""
    order = ", ".join([*([first] if first else []), *LINE_ORDER])
    inner = f"SELECT {_FIXED}, year(o_orderdate)::INT AS order_year, r_name AS cust_region, sn.n_name AS supp_nation, p_type, p_name, round(p_retailprice * 100)::BIGINT AS retail_cents FROM {FLAT_FROM}"
    return f"f AS (SELECT row_number() OVER (ORDER BY {order})::BIGINT AS eid, * FROM ({inner}))"


VISITS = """v AS (SELECT o_orderkey, o_custkey AS person, year(o_orderdate)::INT AS year, o_orderpriority AS priority,
 round(c_acctbal * 100)::BIGINT AS cost_cents, (c_nationkey + 1)::BIGINT AS rate FROM orders JOIN customer ON c_custkey = o_custkey)"""


def sequential_draws(n: str, s: int, samples: int, seed: int) -> str:
    """CTE kept: ids of without-replacement samples, drawn one after another."""
    a = draw_sql(["sid", "i + 1"], f"({n}) - {s} + i + 1", seed, "wor")
    return f"""seq AS (SELECT r.sid::BIGINT AS sid, 0::BIGINT AS i, []::BIGINT[] AS got FROM range({samples}) r(sid)
 UNION ALL SELECT sid, i + 1, CASE WHEN list_contains(got, {a}) THEN list_append(got, (({n}) - {s} + i + 1)::BIGINT) ELSE list_append(got, {a}) END
 FROM seq WHERE i < {s}), kept AS (SELECT sid, unnest(got) AS eid FROM seq WHERE i = {s})"""


def sequential_strata(alloc: str, samples: int, seed: int) -> str:
    """CTE kept: (sid, j, eid) drawn one after another in each stratum of ``alloc`` (j, d, k, p)."""
    reach = "(d - k + i + 1)"
    a = f"(p + {draw_sql(['sid', 'j', 'i + 1'], reach, seed, 'strat')})"
    return f"""seq AS (SELECT r.sid::BIGINT AS sid, j, d, k, p, 0::BIGINT AS i, []::BIGINT[] AS got FROM {alloc}, range({samples}) r(sid)
 UNION ALL SELECT sid, j, d, k, p, i + 1, CASE WHEN list_contains(got, {a}) THEN list_append(got, (p + {reach})::BIGINT) ELSE list_append(got, {a}::BIGINT) END
 FROM seq WHERE i < k), kept AS (SELECT sid, j, d, k, unnest(got) AS eid FROM seq WHERE i = k)"""


def strata(source: str, keys: str) -> str:
    """CTE z: (j, keys, d) of a relation."""
    return f"z AS (SELECT row_number() OVER (ORDER BY {keys})::BIGINT AS j, * FROM (SELECT {keys}, count(*)::BIGINT AS d FROM {source} GROUP BY {keys}))"


def threshold(s: int) -> str:
    """CTE al: quotas by trying every common limit; j, d, k, p and the keys of z."""
    return f"""kk AS (SELECT max(c) AS c FROM range(1, {s} + 1) t(c) WHERE (SELECT sum(least(d, c)) FROM z) <= {s}),
al AS (SELECT z.*, least(d, c)::BIGINT AS k, (sum(d) OVER (ORDER BY j) - d)::BIGINT AS p FROM z, kk)"""


def scaled(query, rows: str, factor: str) -> str:
    """Point estimates of an ``AggregateQuery`` whose groups are strata (or all): sums times a factor."""
    keys = ", ".join(query.group_by)
    out = []
    for a in query.aggs:
        y, x = f"sum(({a.expr})::HUGEINT)::DOUBLE", f"sum(({a.over if a.kind == 'ratio' else '1'})::HUGEINT)::DOUBLE"
        value = {"sum": f"{y} * ({factor})", "count": f"{x} * ({factor})"}.get(a.kind, f"({y} * ({factor})) / ({x} * ({factor}))")
        out.append(f"{value} AS {a.alias}" if a.kind in ("sum", "count") else f"round({value}, 6) AS {a.alias}")
    group = f" GROUP BY {keys}, d, k" if keys and "k" in factor else f" GROUP BY {keys}" if keys else ""
    return f"SELECT {keys + ', ' if keys else ''}{', '.join(out)} FROM {rows} WHERE {query.where}{group}"


def exact(query, rows: str) -> str:
    keys = ", ".join(query.group_by)
    out = []
    for a in query.aggs:
        y, x = f"sum(({a.expr})::HUGEINT)", f"sum(({a.over if a.kind == 'ratio' else '1'})::HUGEINT)"
        out.append(f"{ {'sum': y, 'count': 'count(*)'}.get(a.kind, f'{y}::DOUBLE / {x}::DOUBLE') } AS {a.alias}")
    return f"SELECT {keys + ', ' if keys else ''}{', '.join(out)} FROM {rows} WHERE {query.where}{f' GROUP BY {keys}' if keys else ''}"
