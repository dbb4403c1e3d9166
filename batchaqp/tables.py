"""The given tables: schemas, loading, fixed-point views, the denormalised table and owner splits.

Money is held in whole cents and rates in whole percent, so sums are exact in any order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .primitives.rank import ranked

#: Columns and types of the star tables and events.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double,"
    " l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string",
}

#: A total order of lineitem: order key and line number alone repeat.
LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate"]

#: Whole numbers that name a line for a draw, without numbering the table; lines that agree in all of them are drawn alike.
LINE_NAME = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "price_cents", "qty")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; star tables are held against their schema."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name in SCHEMAS:
        have = {f.name: f.dataType.simpleString() for f in df.schema}
        for column in SCHEMAS[name].split(","):
            field, kind = column.split()
            if have.get(field, "").replace("timestamp_ntz", "timestamp") != kind:
                raise ValueError(f"{name}.{field} is {have.get(field)}, not {kind}")
    return df


def cents(column: str) -> Column:
    return F.round(F.col(column) * 100).cast("long")


def lineitem_fixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem in fixed point, keys kept."""
    return load(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate",
        F.round("l_quantity").cast("long").alias("qty"),
        cents("l_extendedprice").alias("price_cents"),
        cents("l_discount").alias("disc_pct"),
        cents("l_tax").alias("tax_pct"),
        F.col("l_returnflag").alias("returnflag"),
        F.col("l_linestatus").alias("linestatus"),
    )


def flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem joined with all that it refers to: one row per line, dimensions attached by their keys."""
    nation = load(spark, sf_dir, "nation")
    region = load(spark, sf_dir, "region")
    customer = load(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    customer = customer.select(F.col("c_custkey").alias("o_custkey"), F.col("r_name").alias("cust_region"))
    supplier = load(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
    supplier = supplier.select(F.col("s_suppkey").alias("l_suppkey"), F.col("n_name").alias("supp_nation"))
    part = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type", "p_name", cents("p_retailprice").alias("retail_cents"))
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", F.year("o_orderdate").alias("order_year"))
    lines = lineitem_fixed(spark, sf_dir)
    return lines.join(orders, "l_orderkey").join(customer, "o_custkey").join(part, "l_partkey").join(supplier, "l_suppkey")


def flat_with_ids(spark: SparkSession, sf_dir: str, strata: list[str] | None = None) -> DataFrame:
    """``flat`` with eid 1..n over the total order; with ``strata`` those come first, so that a stratum's ids are a range."""
    return ranked(flat(spark, sf_dir), [*(strata or []), *LINE_ORDER])


def lineitem_with_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ranked(lineitem_fixed(spark, sf_dir), LINE_ORDER)


def visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The introductory example: persons' yearly records joined with what an insurer holds on the person."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("person"), F.year("o_orderdate").alias("year"), F.col("o_orderpriority").alias("priority"))
    insurer = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("person"), cents("c_acctbal").alias("cost_cents"), (F.col("c_nationkey") + 1).cast("long").alias("rate"))
    return orders.join(insurer, "person")


class OwnerSource:
    """A table held by several owners: ``horizontal`` slices of rows, ``vertical`` sets of columns, or ``mixed`` (slices of both)."""

    def __init__(self, table: DataFrame, key: str, owners: int, mode: str = "horizontal"):
        if mode not in ("horizontal", "vertical", "mixed"):
            raise ValueError(mode)
        self.table, self.key, self.owners, self.mode = table, key, owners, mode

    def parts(self) -> list[DataFrame]:
        """What each owner holds; ``key`` must be unique where columns are split."""
        others = [c for c in self.table.columns if c != self.key]
        rows = [self.table.where(F.pmod(F.col(self.key), F.lit(self.owners)) == k) for k in range(self.owners)]
        if self.mode == "horizontal":
            return rows
        if self.mode == "vertical":
            return [self.table.select(self.key, *others[k :: self.owners]) for k in range(self.owners)]
        half = len(others) // 2
        return [part.select(self.key, *cs) for part in rows for cs in (others[:half], others[half:])]

    def united(self) -> DataFrame:
        parts = self.parts()
        if self.mode == "horizontal":
            return self._union(parts)
        if self.mode == "vertical":
            out = parts[0]
            for part in parts[1:]:
                out = out.join(part, self.key)
            return out
        return self._union([a.join(b, self.key) for a, b in zip(parts[::2], parts[1::2])])

    @staticmethod
    def _union(parts: list[DataFrame]) -> DataFrame:
        out = parts[0]
        for part in parts[1:]:
            out = out.unionByName(part)
        return out
