"""Joins that Spark has no operator for, as equi-joins and scans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..primitives.scan import segmented_scan


def range_join(left: DataFrame, right: DataFrame, by: list[str], on: str, other: str, distance: int) -> DataFrame:
    """Pairs with equal ``by`` and left.on < right.other <= left.on + distance, on whole numbers.

    Both sides are bucketed as wide as the distance; a left row looks in its bucket and the next, so no pair is missed or met twice.
    """
    bucket = lambda c: F.floor(F.col(c) / distance)
    spread = left.withColumn("__b", F.explode(F.array(bucket(on), bucket(on) + 1)))
    return spread.join(right.withColumn("__b", bucket(other)), [*by, "__b"]).where((F.col(other) > F.col(on)) & (F.col(other) <= F.col(on) + distance)).drop("__b")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], at: str, value: str) -> DataFrame:
    """Each left row with ``value`` of the last right row of its key at or before it: one union and one scan in two levels, no theta join.

    The scan cuts a key's rows into blocks, so a key that most rows have is no task of its own.

    ``right`` has ``by``, ``at`` and ``value``; at equal times a right row counts as before. Rows without one have null.
    """
    marked = left.withColumns({"__side": F.lit(1), "__v": F.lit(None).cast(right.schema[value].dataType)})
    events = right.select(*by, at, F.lit(0).alias("__side"), F.col(value).alias("__v"))
    both = marked.unionByName(events, allowMissingColumns=True)
    scanned = segmented_scan(both, [at, "__side"], by, "__v", "last_non_null", "__last")
    return scanned.where("__side = 1").withColumn(value, F.col("__last")).drop("__side", "__v", "__last")


def count_within(rows: DataFrame, by: list[str], time: Column, span: int, out: str) -> DataFrame:
    """Adds how many rows of its key lie in the ``span`` up to each row, itself included: a range frame."""
    w = Window.partitionBy(*by).orderBy(time).rangeBetween(-span, 0)
    return rows.withColumn(out, F.count("*").over(w))
