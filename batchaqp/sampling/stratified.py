"""Stratified samples: stratum sizes, quotas by policy, and one graph for the draws of all strata.

Rows are numbered by stratum first, so stratum j has the ids p + 1 .. p + d. Its k draws are steps of the without-replacement rule on
that range; strata never share an id, so all of them are solved together. No window or task holds a stratum of the table as a whole.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..primitives.rank import ranked
from ..primitives.scan import prefix_scan
from ..rng import draw_index
from ..session import settled
from .batches import attach, refuse
from .without_replacement import KERNEL_ROWS, jump_count, jumped, reduced, sample_slots, selected, solved

#: Strata up to which one window numbers them; more are ranked in parallel.
FEW_STRATA = 100_000


def stratum_sizes(table: DataFrame, gid: list[str]) -> DataFrame:
    """(j, gid..., d): strata numbered by their key. Counts combine on the map side, so a stratum with most rows is no burden."""
    sizes = settled(table.groupBy(*gid).agg(F.count("*").alias("d")))
    if sizes.count() > FEW_STRATA:
        return ranked(sizes, gid, "j").select("j", *gid, "d")
    return sizes.select(F.row_number().over(Window.orderBy(*gid)).cast("long").alias("j"), *gid, "d")


def _by_remainder(sizes: DataFrame, share: Column, s: int) -> DataFrame:
    """Whole quotas whose sum is s where sizes allow: shares rounded down, 1 at least, d at most, what is left to the largest remainders."""
    rows = sizes.withColumn("__share", share).withColumn("k", F.greatest(F.lit(1), F.least(F.col("d"), F.floor("__share"))).cast("long"))
    left = s - rows.agg(F.sum("k")).first()[0]
    rows = rows.withColumn("__rest", F.col("__share") - F.floor("__share"))
    while left:
        open_to = F.col("k") < F.col("d") if left > 0 else F.col("k") > 1
        free = rows.where(open_to)
        if free.isEmpty():
            break
        order = [F.desc("__rest"), F.col("j")] if left > 0 else [F.col("__rest"), F.desc("j")]
        # rank among those that can still move
        turn = ranked(free.select("j", "__rest"), order, "__turn").select("j", "__turn")
        moved = rows.join(turn, "j", "left")
        change = F.when(F.col("__turn") <= abs(left), 1 if left > 0 else -1).otherwise(0)
        rows = settled(moved.withColumn("k", F.col("k") + change).drop("__turn"))
        left = s - rows.agg(F.sum("k")).first()[0]
    return rows.drop("__share", "__rest")


def threshold_value(sizes: DataFrame, s: int) -> int:
    """The largest k for which quotas min(k, d) sum to s at most; from the histogram of sizes, of which there are few."""
    totals = sizes.agg(F.count("*").alias("g"), F.sum("d").alias("n"), F.max("d").alias("most")).first()
    if totals["g"] == 0 or totals["g"] > s:
        raise ValueError(f"{totals['g']} strata need a sample size of {totals['g']} at least")
    if totals["n"] <= s:
        return totals["most"]
    histogram = sizes.groupBy("d").agg(F.count("*").alias("m"))
    below = Window.orderBy("d").rowsBetween(Window.unboundedPreceding, 0)
    steps = histogram.select("d", F.sum(F.col("d") * F.col("m")).over(below).alias("taken"), (F.lit(totals["g"]) - F.sum("m").over(below)).alias("over"))
    # with k at a size d: all strata up to d are taken whole, each of the rest gives k
    fits = steps.where(F.col("taken") + F.col("over") * F.col("d") <= s).orderBy(F.desc("d")).limit(1).collect()
    taken, over = (fits[0]["taken"], fits[0]["over"]) if fits else (0, totals["g"])
    return (s - taken) // over


def allocate(sizes: DataFrame, s: int, policy: str = "threshold", weight: Column | None = None, rule: Column | None = None, whole: bool = False) -> DataFrame:
    """Adds the quota k, 1 <= k <= d.

    ``threshold``: min(k, d) with the largest common k; may leave places of s free. Where strata outnumber s no common k exists: an error, or
    with ``whole`` no limit, so that every stratum is taken whole. ``proportional``: by size. ``weighted``: by size times
    ``weight``. ``custom``: ``rule`` over j and d, checked.
    """
    if policy == "threshold":
        if whole and not 1 <= sizes.count() <= s:
            return sizes.withColumn("k", F.col("d"))
        return sizes.withColumn("k", F.least(F.col("d"), F.lit(threshold_value(sizes, s)).cast("long")))
    if policy == "custom":
        out = sizes.withColumn("k", rule.cast("long"))
        if not out.where("k IS NULL OR k < 1 OR k > d").isEmpty():
            raise ValueError("a quota must be in 1..d")
        return out
    if policy not in ("proportional", "weighted"):
        raise ValueError(policy)
    mass = F.col("d") if policy == "proportional" else F.col("d") * weight
    total = sizes.agg(F.sum(mass)).first()[0]
    return _by_remainder(sizes, mass * s / total, s)


def offsets(alloc: DataFrame) -> DataFrame:
    """Adds p, the number of rows in earlier strata, and q, the number of places that they have in a sample."""
    alloc = settled(alloc)
    if alloc.count() <= FEW_STRATA:
        before = Window.orderBy("j").rowsBetween(Window.unboundedPreceding, -1)
        zero = F.lit(0).cast("long")
        return settled(alloc.withColumns({"p": F.coalesce(F.sum("d").over(before), zero), "q": F.coalesce(F.sum("k").over(before), zero)}))
    rows = prefix_scan(prefix_scan(alloc, ["j"], "d", "sum", "__d"), ["j"], "k", "sum", "__k")
    return settled(rows.withColumn("p", F.col("__d") - F.col("d")).withColumn("q", F.col("__k") - F.col("k")).drop("__d", "__k"))


def draws(alloc: DataFrame, samples: int, seed: int, places: int | None = None) -> DataFrame:
    """(sid, j, floor, a, b): every stratum's draws in every sample. floor is the last id that isn't a step of its own.

    All places of all samples come from a range, which is as parallel as the result is large; each looks up what its place is. A list of
    at most ``KERNEL_ROWS`` places is broadcast, and the draws stay where they are, sample by sample.
    """
    places = (alloc.agg(F.sum("k")).first()[0] or 0) if places is None else places
    slots = alloc.select("j", "d", "k", "p", "q", F.explode(F.sequence(F.lit(1).cast("long"), F.col("k"))).alias("o")).withColumn("slot", F.col("q") + F.col("o") - 1)
    at = sample_slots(alloc.sparkSession, samples if places else 0, max(1, places))
    each = at.join(F.broadcast(slots) if places <= KERNEL_ROWS else slots, "slot")
    reach = F.col("d") - F.col("k") + F.col("o")
    a = F.col("p") + draw_index([F.col("sid"), F.col("j"), F.col("o")], reach, seed, "strat")
    return each.select("sid", "j", (F.col("p") + F.col("d") - F.col("k")).alias("floor"), a.alias("a"), (F.col("p") + reach).alias("b"))


def indices(alloc: DataFrame, s: int, samples: int, seed: int, sigma: int = 40, variant: str = "auto") -> DataFrame:
    """(sid, j, eid): ids by stratum order. ``alloc`` has j, d, k, p, q."""
    n, places = alloc.agg(F.sum("d"), F.sum("k")).first()
    places = places or 0
    rounds, drawn = jump_count(n or 1, s, sigma), draws(alloc, samples, seed, places)
    if variant == "joins" or variant == "auto" and places > KERNEL_ROWS:
        by = ["sid", "j"]
        return selected(jumped(reduced(drawn, by), by, rounds), by, "floor").select("sid", "j", "eid")
    if places > KERNEL_ROWS:
        raise ValueError(f"the kernel takes samples of {KERNEL_ROWS} rows at most")
    return solved(drawn, max(1, places), rounds, ["j"])


def batch(table: DataFrame, gid: list[str], order: list[str], s: int, seed: int, policy: str = "threshold", samples: int | None = None, variant: str = "auto", **how: Column) -> tuple[DataFrame, DataFrame]:
    """(samples with rows and j, d, k; the allocation). eid counts by stratum, then ``order``; an eid that the table has gives way."""
    refuse(table, ("sid", "j", "d", "k"))
    alloc = offsets(allocate(stratum_sizes(table, gid), s, policy, **how))
    n, places = alloc.agg(F.sum("d"), F.sum("k")).first()
    numbered = ranked(table.drop("eid"), [*gid, *order])
    samples = samples if samples is not None else n // s
    ids = indices(alloc, s, samples, seed, variant=variant)
    return attach(ids.join(alloc.select("j", "d", "k"), "j"), numbered, samples * (places or 0)), alloc


def public_batch(table: DataFrame, gid: list[str], order: list[str], quotas: DataFrame, samples: int, seed: int) -> DataFrame:
    """Where sizes and quotas are public: the same draws without padding, quotas given as (gid..., k). Null is a stratum like any other."""
    refuse(table, ("sid", "j", "d", "k"))
    given = quotas.select(*[F.col(g).alias(f"__{g}") for g in gid], F.col("k").alias("__k"))
    same = reduce(lambda x, y: x & y, [F.col(g).eqNullSafe(F.col(f"__{g}")) for g in gid])
    sizes = stratum_sizes(table, gid).join(given, same).select("j", *gid, "d", F.least("__k", "d").alias("k"))
    alloc = offsets(sizes)
    most, places = alloc.agg(F.max("k"), F.sum("k")).first()
    ids = indices(alloc, max(2, most), samples, seed)
    return attach(ids.join(alloc.select("j", "d", "k"), "j"), ranked(table.drop("eid"), [*gid, *order]), samples * places)
