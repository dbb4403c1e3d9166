"""Prefix and segmented scans with an associative operator, in two levels: within blocks, then over block totals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .rank import ranked

BLOCK = 1_000_000

_FOLD = {
    "sum": F.sum,
    "max": F.max,
    "min": F.min,
    "xor": F.bit_xor,
    "last_non_null": lambda c: F.last(c, ignorenulls=True),
}


def _joined(op: str, carried: Column, own: Column) -> Column:
    both = {"sum": carried + own, "max": F.greatest(carried, own), "min": F.least(carried, own), "xor": carried.bitwiseXOR(own)}
    return F.coalesce(own, carried) if op == "last_non_null" else F.coalesce(both[op], own, carried)


def segmented_scan(df: DataFrame, order: list[str], segment: list[str], value: str, op: str = "sum", out: str = "scan", block: int = BLOCK) -> DataFrame:
    """``out``: running ``op`` of value within each segment, by order. A long segment is many blocks, so no task holds it whole."""
    fold, rows = _FOLD[op], ranked(df, [*segment, *order], "__at")
    rows = rows.withColumn("__block", F.floor((F.col("__at") - 1) / block))
    keys = [*segment, "__block"]
    inside = Window.partitionBy(*keys).orderBy("__at").rowsBetween(Window.unboundedPreceding, 0)
    totals = rows.groupBy(*keys).agg((F.max_by(value, F.when(F.col(value).isNotNull(), F.col("__at"))) if op == "last_non_null" else fold(value)).alias("__total"))
    earlier = Window.partitionBy(*segment).orderBy("__block").rowsBetween(Window.unboundedPreceding, -1) if segment else Window.orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)
    carried = totals.select(*keys, fold("__total").over(earlier).alias("__carry"))
    both = rows.withColumn("__own", fold(value).over(inside)).alias("r").join(carried.alias("c"), [F.col(f"r.{k}").eqNullSafe(F.col(f"c.{k}")) for k in keys])
    return both.select("r.*", _joined(op, F.col("c.__carry"), F.col("r.__own")).alias(out)).drop("__at", "__block", "__own")


def prefix_scan(df: DataFrame, order: list[str], value: str, op: str = "sum", out: str = "scan", block: int = BLOCK) -> DataFrame:
    """Running ``op`` over all rows by order. Block totals are n / block rows."""
    return segmented_scan(df, order, [], value, op, out, block)
