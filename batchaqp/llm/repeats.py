"""Later occurrences of equal units, without pairs: count, keep what repeats, find the first of each, mark the others."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed


def later_occurrences(units: DataFrame) -> DataFrame:
    """Rows of ``units`` (doc_id, text_key, place, k1, k2, ...) that equal an earlier one in (k1, k2)."""
    return with_first(units).drop("first")


def with_first(units: DataFrame) -> DataFrame:
    """The same, with ``first``: doc_id, text_key and place of the earliest.

    Earlier: by doc_id (null first), text_key, place. Counting combines on the map side, so a unit that a third of all documents have
    costs a row per task; the joins are plain ones, which adaptive execution splits where one key is large.
    """
    # half the key finds all that may repeat with less to move; the whole key decides below. Written first, so that the join reads
    # shuffles on both sides and a large key can be split between tasks
    counted = checkpointed(units.groupBy("k1").agg(F.count("*").alias("__n")).where("__n > 1").drop("__n"))
    repeated = checkpointed(units.join(counted, "k1"))
    here = F.struct("doc_id", "text_key", "place")
    first = checkpointed(repeated.groupBy("k1", "k2").agg(F.min(here).alias("first")))
    return repeated.join(first, ["k1", "k2"]).where(~F.col("first").eqNullSafe(here))


def rewritten(docs: DataFrame, decisions: DataFrame, new_text: str, extra: dict[str, str]) -> DataFrame:
    """``docs`` with text replaced by SQL ``new_text`` where a decision row (doc_id, text_key, ...) exists; all columns and rows kept.

    ``extra`` adds columns by SQL; both see the columns of the decision as ``d.name``, which are null for documents without one. A column
    of the same name in ``docs`` gives way.
    """
    names = [c for c in docs.columns if c not in extra]
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    left = docs.select(*names, F.col("doc_id").cast("long").alias("__id"), F.xxhash64(text).alias("__key")).alias("x")
    right = decisions.withColumn("__some", F.lit(True)).alias("d")
    both = left.join(right, F.expr("x.__id <=> d.doc_id AND x.__key = d.text_key"), "left")
    shown = [F.expr(f"CASE WHEN d.__some THEN {new_text} ELSE x.text END").alias(c) if c == "text" else F.col(f"x.`{c}`").alias(c) for c in names]
    return both.select(*shown, *[F.expr(sql).alias(c) for c, sql in extra.items()])
