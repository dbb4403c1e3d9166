"""Shuffle and with-replacement batches, and what all batches share: attaching rows to drawn ids.

A batch has n/s samples of s rows by default; a last partial slice is dropped. ``samples`` asks for fewer, where a table is too large to
be copied whole. Tables carry eid 1..n.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..primitives.rank import ranked
from ..rng import draw_index, random_key

#: Ids that may be broadcast: some MB.
BROADCAST_IDS = 1 << 17


def sample_count(n: int, s: int, samples: int | None) -> int:
    if not 1 <= s <= n:
        raise ValueError(f"sample size {s} is not in 1..{n}")
    return n // s if samples is None else samples


def refuse(table: DataFrame, names: tuple[str, ...]) -> None:
    """Raises where a table has columns that a sample adds."""
    clash = sorted(set(names) & set(table.columns))
    if clash:
        raise ValueError(f"the table's columns {clash} have names that samples use; rename them")


def attach(ids: DataFrame, table: DataFrame, drawn: int | None = None) -> DataFrame:
    """Drawn ids with the rows they name. Ids are small, so they go to the data's partitioning; only drawn rows go on to their samples.

    ``drawn`` is how many ids there are. Spark takes ids that are made in place for as few as their samples, so it would broadcast any number
    of them, through the driver: over ``BROADCAST_IDS`` both sides are shuffled.
    """
    refuse(table, tuple(c for c in ids.columns if c != "eid"))
    return (ids.hint("merge") if drawn is not None and drawn > BROADCAST_IDS else ids).join(table, "eid")


def shuffle_batch(table: DataFrame, s: int, seed: int, n: int | None = None, rest: bool = False) -> DataFrame:
    """A permutation of all rows cut in slices of s: slices don't overlap and are not independent of each other.

    The range shuffle by random key is the permutation. Not for tables with a private row count, and it amplifies no privacy. ``rest`` keeps
    the last slice where it is shorter than s, so that no row is left out.
    """
    n = table.count() if n is None else n
    total = n if rest else sample_count(n, s, None) * s
    placed = ranked(table.withColumn("__key", random_key([F.col("eid")], seed, "shuffle")), ["__key", "eid"], "__at").drop("__key")
    cut = placed.where(F.col("__at") <= total)
    return cut.withColumn("sid", F.floor((F.col("__at") - 1) / s)).withColumn("pos", (F.col("__at") - 1) % s + 1).drop("__at")


def permutation(n: int, seed: int) -> list[int]:
    """The same shuffle in one place, for small n."""
    import hashlib

    return sorted(range(1, n + 1), key=lambda i: (hashlib.md5(f"{seed}|shuffle|{i}".encode()).hexdigest(), i))


def replacement_ids(spark: SparkSession, n: int, s: int, seed: int, samples: int | None = None) -> DataFrame:
    """(sid, pos, eid): independent uniform ids. No shuffle: a range split by sample."""
    count = sample_count(n, s, samples)
    at = spark.range(count * s).select(F.floor(F.col("id") / s).alias("sid"), (F.col("id") % s + 1).alias("pos"))
    return at.withColumn("eid", draw_index([F.col("sid"), F.col("pos")], n, seed, "wr"))


def replacement_batch(table: DataFrame, s: int, seed: int, samples: int | None = None, n: int | None = None) -> DataFrame:
    """Samples with replacement; ``n`` is the number of real rows where padding follows them."""
    n = table.count() if n is None else n
    return attach(replacement_ids(table.sparkSession, n, s, seed, samples), table)


def replacement_single(table: DataFrame, s: int, seed: int) -> DataFrame:
    """One sample with replacement."""
    return replacement_batch(table, s, seed, samples=1)


def single_scan(table: DataFrame, s: int, seed: int) -> DataFrame:
    """One sample by a scan of all rows: the s smallest random keys."""
    keyed = table.withColumn("__key", random_key([F.col("eid")], seed, "scan"))
    return keyed.orderBy("__key", "eid").limit(s).drop("__key")


def trimmed(sample: DataFrame, size: int, seed: int) -> DataFrame:
    """``size`` rows of a larger sample without replacement: again one without replacement, by a random key of its own for each sample."""
    sid = F.col("sid") if "sid" in sample.columns else F.lit(0)
    keyed = sample.withColumn("__key", random_key([sid, F.col("eid")], seed, "trim"))
    return keyed.orderBy("__key", "eid").limit(size).drop("__key")


def prefix(batch: DataFrame, size: int) -> DataFrame:
    """The first rows of each sample: a sample of any smaller size, for shuffle and with-replacement batches."""
    return batch.where(F.col("pos") <= size)


def padded(table: DataFrame, to: int, n: int | None = None) -> DataFrame:
    """``table`` (eid 1..n) with padding rows up to ``to``: is_real tells them apart, and real rows come first."""
    slots = table.sparkSession.range(1, to + 1).withColumnRenamed("id", "eid")
    return slots.join(table.withColumn("is_real", F.lit(True)), "eid", "left").withColumn("is_real", F.coalesce("is_real", F.lit(False)))


