"""Dense ranks over a total order without a one-task window."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import partitions, settled

#: A row's place in its partition is in the low bits of monotonically_increasing_id, the partition above them.
_PLACE_BITS = 33


def ranked(df: DataFrame, order: list[str | Column], out: str = "eid") -> DataFrame:
    """Adds ranks 1..n by ``order`` (a total order makes them reproducible). One range shuffle; the only broadcast is a row per partition."""
    spark = df.sparkSession
    keys = [F.col(o) if isinstance(o, str) else o for o in order]
    sorted_rows = df.repartitionByRange(partitions(spark), *keys).sortWithinPartitions(*keys)
    placed = settled(sorted_rows.withColumn("__m", F.monotonically_increasing_id()))
    bucket = F.shiftright("__m", _PLACE_BITS)
    sizes = placed.groupBy(bucket.alias("__b")).agg(F.count("*").alias("__n"))
    before = F.sum("__n").over(Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select("__b", F.coalesce(before, F.lit(0)).alias("__o"))
    rank = F.col("__o") + F.col("__m").bitwiseAND(F.lit((1 << _PLACE_BITS) - 1)) + 1
    return placed.withColumn("__b", bucket).join(F.broadcast(offsets), "__b").withColumn(out, rank).drop("__b", "__o", "__m")


def total_sort(df: DataFrame, order: list[str | Column]) -> DataFrame:
    """Globally sorted rows: one range shuffle and a local sort."""
    return df.orderBy(*order)
