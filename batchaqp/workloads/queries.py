"""The workloads' aggregate queries. Money is in whole units: price cents times percent, so all sums are exact."""

from __future__ import annotations

from ..online.spec import Agg, AggregateQuery

VOLUME = "price_cents * (100 - disc_pct)"
CHARGE = "price_cents * (100 - disc_pct) * (100 + tax_pct)"
#: Twice the profit, in hundredths of cents: supply cost is taken as half the retail price.
PROFIT = "2 * price_cents * (100 - disc_pct) - 100 * retail_cents * qty"
SHIPPED = "l_shipdate <= timestamp '2001-08-03 00:00:00'"

PRICING_AGGS = (
    Agg("count", "n_lines"),
    Agg("sum", "sum_qty", "qty"),
    Agg("sum", "sum_price", "price_cents"),
    Agg("sum", "sum_volume", VOLUME),
    Agg("sum", "sum_charge", CHARGE),
    Agg("sum", "sum_disc", "disc_pct"),
    Agg("avg", "avg_qty", "qty"),
    Agg("avg", "avg_price", "price_cents"),
    Agg("avg", "avg_disc", "disc_pct"),
)

PRICING = AggregateQuery(PRICING_AGGS, SHIPPED, ("returnflag", "linestatus"))
PRICING_TOTAL = AggregateQuery(PRICING_AGGS, SHIPPED)
MARKET_SHARE = AggregateQuery(
    (
        Agg("sum", "nation_volume", f"CASE WHEN supp_nation = 'NATION_1' THEN {VOLUME} ELSE 0 END"),
        Agg("sum", "volume", VOLUME),
        Agg("ratio", "share", f"CASE WHEN supp_nation = 'NATION_1' THEN {VOLUME} ELSE 0 END", VOLUME),
    ),
    "cust_region = 'AMERICA' AND p_type = 'ECONOMY' AND order_year IN (1995, 1996)",
    ("order_year",),
)
PROFIT_BY_NATION = AggregateQuery((Agg("sum", "profit", PROFIT),), "p_name LIKE '%blue%'", ("supp_nation",))
COST_BY_PRIORITY = AggregateQuery((Agg("sum", "cost", "cost_cents * rate"),), "year = 2000", ("priority",))
