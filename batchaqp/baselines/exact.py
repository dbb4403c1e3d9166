"""Exact engines: on the denormalised table, on base tables with aggregation before joins, decomposed by group, and plain SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..online.estimate import exact
from ..online.spec import AggregateQuery
from ..tables import cents, lineitem_fixed, load


def exact_flat(table: DataFrame, query: AggregateQuery) -> DataFrame:
    """Full scan of the denormalised table."""
    return exact(table, query)


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lineitem_fixed(spark, sf_dir).select("l_orderkey", "l_partkey", "l_suppkey", "qty", "price_cents", "disc_pct")


def market_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Market share by year on base tables: dimensions cut rows by semi-joins, sums are taken before the last join."""
    nation = load(spark, sf_dir, "nation")
    america = nation.join(load(spark, sf_dir, "region").where("r_name = 'AMERICA'"), F.col("n_regionkey") == F.col("r_regionkey"), "left_semi")
    customers = load(spark, sf_dir, "customer").join(america, F.col("c_nationkey") == F.col("n_nationkey"), "left_semi").select("c_custkey")
    orders = load(spark, sf_dir, "orders").where("year(o_orderdate) IN (1995, 1996)").join(customers, F.col("o_custkey") == F.col("c_custkey"), "left_semi")
    economy = load(spark, sf_dir, "part").where("p_type = 'ECONOMY'").select("p_partkey")
    lines = _lines(spark, sf_dir).join(economy, F.col("l_partkey") == F.col("p_partkey"), "left_semi")
    dated = lines.join(orders.select(F.col("o_orderkey").alias("l_orderkey"), F.year("o_orderdate").alias("order_year")), "l_orderkey")
    eager = dated.groupBy("order_year", "l_suppkey").agg(F.sum(F.col("price_cents") * (100 - F.col("disc_pct"))).alias("v"))
    named = eager.join(load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey"), "l_suppkey")
    ours = named.join(nation.select(F.col("n_nationkey").alias("s_nationkey"), "n_name"), "s_nationkey")
    nation_volume = F.sum(F.when(F.col("n_name") == "NATION_1", F.col("v")).otherwise(0))
    return ours.groupBy("order_year").agg(nation_volume.alias("nation_volume"), F.sum("v").alias("volume")).withColumn("share", F.col("nation_volume").cast("double") / F.col("volume").cast("double"))


def _profit(spark: SparkSession, sf_dir: str, nations: list[int] | None = None) -> DataFrame:
    blue = load(spark, sf_dir, "part").where("p_name LIKE '%blue%'").select(F.col("p_partkey").alias("l_partkey"), cents("p_retailprice").alias("retail_cents"))
    suppliers = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    if nations is not None:
        suppliers = suppliers.where(F.col("s_nationkey").isin(nations))
    lines = _lines(spark, sf_dir).join(blue, "l_partkey")
    profit = 2 * F.col("price_cents") * (100 - F.col("disc_pct")) - 100 * F.col("retail_cents") * F.col("qty")
    eager = lines.groupBy("l_suppkey").agg(F.sum(profit).alias("p"))
    named = eager.join(suppliers, "l_suppkey").groupBy("s_nationkey").agg(F.sum("p").alias("profit"))
    nation = load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_name").alias("supp_nation"))
    return named.join(nation, "s_nationkey").select("supp_nation", "profit")


def profit_by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Profit by supplier nation on base tables, summed by supplier before the join."""
    return _profit(spark, sf_dir)


def profit_decomposed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same as one query for each nation, as an engine for one group at a time must do."""
    out = None
    for (key,) in load(spark, sf_dir, "nation").select("n_nationkey").orderBy("n_nationkey").collect():
        one = _profit(spark, sf_dir, [key])
        out = one if out is None else out.unionByName(one)
    return out


def is_acyclic(edges: list[frozenset[str]]) -> bool:
    """Ear removal on a hypergraph: columns of one relation only go, relations inside others go."""
    left = [set(e) for e in edges]
    while True:
        changed = False
        for e in left:
            alone = {v for v in e if sum(v in f for f in left) == 1}
            if alone:
                e -= alone
                changed = True
        for k, e in enumerate(left):
            if not e or any(e <= f for m, f in enumerate(left) if m != k):
                left.pop(k)
                changed = True
                break
        if not left:
            return True
        if not changed:
            return False


def is_free_connex(relations: list[set[str]], head: set[str]) -> bool:
    """Acyclic, and still so with the output columns as one more relation."""
    edges = [frozenset(r) for r in relations]
    return is_acyclic(edges) and is_acyclic([*edges, frozenset(head)])
