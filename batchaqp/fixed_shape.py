"""Fixed-shape lane: results whose row counts depend on public sizes only (n, s, slots), never on the data.

Rows that a clear plan would drop become padding: is_real is false, payload null. ``is_real`` decides, null payload does not. What is fixed
is the shape of each function's result; inside, Spark's own steps still see how many rows are real. More groups than places are an error.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .online.spec import AggregateQuery
from .primitives.movement import compact, pk_join
from .primitives.rank import ranked
from .sampling.stratified import allocate
from .session import settled


def filtered(rows: DataFrame, where: str) -> DataFrame:
    """All rows stay; those outside the filter turn into padding."""
    return rows.withColumn("is_real", F.col("is_real") & F.coalesce(F.expr(where), F.lit(False)))


def joined(fact: DataFrame, dim: DataFrame, key: str) -> DataFrame:
    """As many rows as ``fact``; an unmatched row is padding."""
    hit = pk_join(dim, fact.withColumnRenamed("is_real", "__was"), key)
    return hit.withColumn("is_real", F.col("is_real") & F.col("__was")).drop("__was")


def _fitting(groups: DataFrame, slots: int) -> DataFrame:
    groups = settled(groups)
    found = groups.count()
    if found > slots:
        raise ValueError(f"{found} groups don't fit {slots} places")
    return groups


def stratum_slots(rows: DataFrame, gid: list[str], slots: int) -> DataFrame:
    """(j, gid..., d, is_real) in ``slots`` places, strata first; padding strata have d = 0, which no draw or quota uses."""
    real = rows.where("is_real").groupBy(*gid).agg(F.count("*").alias("d")).withColumn("is_real", F.lit(True))
    real = _fitting(real, slots)
    numbered = compact(real, gid, "is_real", slots, "j")
    places = rows.sparkSession.range(1, slots + 1).withColumnRenamed("id", "j")
    return places.join(numbered, "j", "left").withColumns({"d": F.coalesce("d", F.lit(0)), "is_real": F.coalesce("is_real", F.lit(False))})


def quota_slots(slots: DataFrame, s: int, policy: str = "threshold") -> DataFrame:
    """Adds k: 0 for padding strata."""
    real = allocate(slots.where("is_real"), s, policy).select("j", "k")
    return slots.join(real, "j", "left").withColumn("k", F.coalesce("k", F.lit(0)))


def aggregated(rows: DataFrame, query: AggregateQuery, slots: int) -> DataFrame:
    """Groups of the real rows in ``slots`` places: group keys, aggregates as whole-number sums, is_real."""
    kept = filtered(rows, query.where)
    sums = [(F.sum(F.when(F.col("is_real"), F.expr(a.expr).cast("long")).otherwise(0)) if a.kind != "count" else F.sum(F.col("is_real").cast("long"))).alias(a.alias) for a in query.aggs]
    if not query.group_by:
        return kept.agg(*sums, F.max("is_real").alias("is_real"))
    groups = kept.groupBy(*query.group_by).agg(*sums, F.max("is_real").alias("is_real")).where("is_real")
    numbered = ranked(_fitting(groups, slots), list(query.group_by), "slot")
    places = rows.sparkSession.range(1, slots + 1).withColumnRenamed("id", "slot")
    return places.join(numbered, "slot", "left").withColumn("is_real", F.coalesce("is_real", F.lit(False)))
