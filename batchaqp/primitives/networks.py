"""Data-independent networks on small inputs, for validation: bitonic sorting, compaction and expansion routing."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import settled


def bitonic_schedule(size: int) -> list[tuple[int, int]]:
    """(block, distance) of each layer for a power of two: log2(size) * (log2(size) + 1) / 2 layers."""
    if size < 1 or size & (size - 1):
        raise ValueError("size must be a power of two")
    levels = size.bit_length() - 1
    return [(1 << stage, 1 << step) for stage in range(1, levels + 1) for step in range(stage - 1, -1, -1)]


def bitonic_sort(df: DataFrame, key: str, size: int) -> DataFrame:
    """``df`` has pos 0..m-1 and a key; returns size rows by place (pos, key), padding last. Each layer joins places to their partners."""
    slots = df.sparkSession.range(size).withColumnRenamed("id", "pos")
    rows = slots.join(df.select("pos", F.col(key).alias("key")), "pos", "left").withColumn("pad", F.col("key").isNull().cast("int"))
    for layer, (block, distance) in enumerate(bitonic_schedule(size)):
        other = rows.select(F.col("pos").bitwiseXOR(F.lit(distance)).alias("pos"), F.struct("pad", "key").alias("theirs"))
        met = rows.withColumn("mine", F.struct("pad", "key")).join(other, "pos")
        up = F.col("pos").bitwiseAND(F.lit(block)) == 0
        first = F.col("pos").bitwiseAND(F.lit(distance)) == 0
        kept = F.when(up == first, F.least("mine", "theirs")).otherwise(F.greatest("mine", "theirs"))
        rows = met.select("pos", kept.alias("k")).select("pos", "k.key", "k.pad")
        rows = settled(rows) if layer % 3 == 2 else rows
    return rows.select("pos", "key")


def route(moves: list[int | None], size: int) -> list[int | None]:
    """Places items at increasing targets by halving distances; moves[i] is item i's target at or after i, None for no item.

    Checks on the way that no two items meet, as holds when targets keep the order of items and distances don't shrink.
    """
    at: list[tuple[int, int] | None] = [None if t is None else (i, t) for i, t in enumerate(moves)] + [None] * (size - len(moves))
    distance = 1 << max(0, size - 1).bit_length()
    while distance:
        new: list[tuple[int, int] | None] = [None] * size
        for place, item in enumerate(at):
            if item is not None:
                goal = place + distance if item[1] - place >= distance else place
                if new[goal] is not None:
                    raise ValueError("two items meet")
                new[goal] = item
        at, distance = new, distance // 2
    return [None if item is None else item[0] for item in at]
