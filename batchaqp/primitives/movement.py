"""Compaction, expansion and key joins, in a clear form and in one whose row counts depend on public sizes only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .rank import ranked

CHUNK = 10_000


def compact(df: DataFrame, order: list[str], mark: str, size: int | None = None, out: str = "pos") -> DataFrame:
    """Marked rows first, both parts in order, renumbered 1..n; ``size`` keeps that many places."""
    rows = ranked(df, [F.when(F.col(mark), 0).otherwise(1), *order], out)
    return rows if size is None else rows.where(F.col(out) <= size)


def expand(df: DataFrame, order: list[str], count: str, size: int | None = None) -> DataFrame:
    """Each row ``count`` times, in order: adds copy_no (from 1) and pos (from 1). Null and zero counts give no rows.

    A large count is cut into chunks before it is exploded, so one row doesn't make one task's output. With ``size`` the result has that
    many rows always: cut there, or filled up with padding rows whose is_real is false.
    """
    from .scan import prefix_scan

    real = df.where(F.col(count) > 0)
    placed = prefix_scan(real, order, count, "sum", "__end")
    starts = F.sequence(F.lit(0).cast("long"), F.col(count).cast("long") - 1, F.lit(CHUNK).cast("long"))
    chunks = placed.withColumn("__from", F.explode(starts)).repartition("__end", "__from")
    copies = F.sequence(F.col("__from") + 1, F.least(F.col("__from") + CHUNK, F.col(count).cast("long")))
    rows = chunks.withColumn("copy_no", F.explode(copies)).withColumn("pos", F.col("__end") - F.col(count) + F.col("copy_no")).drop("__end", "__from")
    if size is None:
        return rows
    slots = df.sparkSession.range(1, size + 1).withColumnRenamed("id", "pos")
    return slots.join(rows.withColumn("is_real", F.lit(True)), "pos", "left").withColumn("is_real", F.coalesce("is_real", F.lit(False)))


def pk_join(pk: DataFrame, fk: DataFrame, key: str, pad: bool = True) -> DataFrame:
    """Each row of ``fk`` with its one row of ``pk``; with ``pad`` unmatched rows stay, is_real false, so the size is that of fk."""
    how = "left" if pad else "inner"
    marked = pk.withColumn("__hit", F.lit(True))
    joined = fk.join(marked, key, how)
    return joined.withColumn("is_real", F.coalesce("__hit", F.lit(False))).drop("__hit") if pad else joined.drop("__hit")


def repeated_keys(pk: DataFrame, key: str) -> int:
    """How many keys occur more than once: 0 for a key."""
    return pk.groupBy(key).agg(F.count("*").alias("n")).where("n > 1").count()


def natural_join(r: DataFrame, s: DataFrame) -> DataFrame:
    """Inner join on all common columns; may be as large as the product, so the fixed-shape lane never uses it."""
    return r.join(s, [c for c in r.columns if c in s.columns])
