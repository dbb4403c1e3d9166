"""Samples without replacement as a graph problem: all draws of all samples at once.

Drawing s of n one after another, step i draws a in 1..b with b = n - s + i and takes a, or b where a is taken. Draws are edges a-b.
Once every repeated draw is a loop on its own b, the edges form paths; the last node of a path that starts at or below n - s gives way to
that start, all others are taken themselves. The start of each path is found by pointer jumping.

Two forms with equal results: ``joins`` for samples of any size, whose windows hold one repeated draw or one path each, and ``kernel`` for
samples of ``KERNEL_ROWS`` rows at most, where each task draws and solves its own run of samples in numpy and nothing is shuffled.
``auto`` picks by that bound.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..rng import draw_index
from ..session import partitions, settled
from .batches import attach, sample_count

#: Largest sample that a task solves in memory (32 bytes a row and step).
KERNEL_ROWS = 1 << 20


def jump_count(n: int, s: int, sigma: int = 40, mode: str = "reduced") -> int:
    """Rounds of jumping: ``exact`` always suffices; ``reduced`` fails with probability 2^-sigma at most."""
    exact = max(0, math.ceil(math.log2(s))) if s > 1 else 0
    if mode == "exact":
        return exact
    return min(exact, math.ceil(math.log2(sigma + 2 * math.e * math.log(max(2, n)))))


def edges(spark: SparkSession, n: int, s: int, seed: int, samples: int | None = None) -> DataFrame:
    """(sid, i, a, b): the draws of all samples. Made in place from a range that is split by sample."""
    count = sample_count(n, s, samples)
    at = spark.range(count * s).select(F.floor(F.col("id") / s).alias("sid"), (F.col("id") % s + 1).alias("i"))
    b = F.lit(n - s).cast("long") + F.col("i")
    return at.withColumn("b", b).withColumn("a", draw_index([F.col("sid"), F.col("i")], F.col("b"), seed, "wor")).select("sid", "i", "a", "b")


def reduced(drawn: DataFrame, by: list[str]) -> DataFrame:
    """Repeats of a tail become loops, so a node has one edge in and one out at most, loops apart."""
    w = Window.partitionBy(*by, "a").orderBy("b")  # repeats of one draw only, never a whole sample
    return drawn.withColumn("__turn", F.row_number().over(w)).withColumn("a", F.when(F.col("__turn") > 1, F.col("b")).otherwise(F.col("a"))).drop("__turn")


def jumped(paths: DataFrame, by: list[str], rounds: int, early_stop: bool = False) -> DataFrame:
    """Each edge's tail becomes the start of its path. ``early_stop`` ends once nothing moves, which depends on the data."""
    for turn in range(rounds):
        tails = paths.select(*by, F.col("b").alias("a"), F.col("a").alias("__next"))
        moved = paths.join(tails, [*by, "a"], "left")
        step = F.coalesce("__next", "a")
        if early_stop:
            moved = settled(moved.withColumn("__moved", step != F.col("a")).withColumn("a", step).drop("__next"))
            still = moved.where("__moved").isEmpty()
            paths = moved.drop("__moved")
            if still:
                break
        else:
            paths = moved.withColumn("a", step).drop("__next")
            paths = settled(paths) if turn % 3 == 2 else paths
    return paths


def selected(rooted: DataFrame, by: list[str], limit: str) -> DataFrame:
    """eid of each edge: its own b, but for the last edge of a start at or below ``limit``, which gives that start."""
    w = Window.partitionBy(*by, "a").orderBy(F.desc("b"))  # one path
    last = F.col("__turn") == 1
    marked = rooted.withColumn("__turn", F.row_number().over(w))
    return marked.withColumn("eid", F.when((F.col("a") <= F.expr(limit)) & last, F.col("a")).otherwise(F.col("b"))).drop("__turn")


def solve(a: np.ndarray, b: np.ndarray, rounds: int, first: np.ndarray | None = None) -> np.ndarray:
    """ids of one sample whose b are consecutive and ascending, or of many at once: ``first`` is the place where each row's sample begins."""
    first = np.zeros(len(b), np.int64) if first is None else first
    base = b[first] if len(b) else b
    order = np.lexsort((b, a, first))
    tail, head, group = a[order], b[order], first[order]
    repeat = np.r_[False, (tail[1:] == tail[:-1]) & (group[1:] == group[:-1])][: len(b)]
    parent = np.empty(len(b), np.int64)
    parent[order] = np.where(repeat, head, tail)
    for _ in range(rounds):
        inner = np.flatnonzero(parent >= base)
        parent[inner] = parent[first[inner] + parent[inner] - base[inner]]
    order = np.lexsort((b, parent, first))
    root, group = parent[order], first[order]
    last = np.r_[(root[1:] != root[:-1]) | (group[1:] != group[:-1]), True][: len(b)]
    out = np.empty(len(b), np.int64)
    out[order] = np.where((root < base[order]) & last, root, b[order])
    return out


def sample_slots(spark: SparkSession, samples: int, places: int) -> DataFrame:
    """(sid, slot): all places of all samples, those of a sample next to each other in one partition. No shuffle."""
    tasks = max(partitions(spark), samples * places >> 22)
    sids = spark.range(0, samples, 1, max(1, min(samples, tasks))).withColumnRenamed("id", "sid")
    return sids.select("sid", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(places - 1).cast("long"))).alias("slot"))


def solved(drawn: DataFrame, places: int, rounds: int, groups: list[str]) -> DataFrame:
    """(sid, groups..., eid) of draws that come sample by sample, ``places`` rows each, by group and b; in place."""
    names = ["sid", *groups, "a", "b"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rest: pd.DataFrame | None = None
        for batch in batches:
            rows = batch if rest is None or not len(rest) else pd.concat([rest, batch], ignore_index=True)
            whole = len(rows) // places * places
            now, rest = rows.iloc[:whole], rows.iloc[whole:]
            if whole:
                keys = now[["sid", *groups]].to_numpy()
                edge = np.r_[True, (keys[1:] != keys[:-1]).any(axis=1)]
                first = np.maximum.accumulate(np.where(edge, np.arange(whole), 0))
                yield now[["sid", *groups]].assign(eid=solve(now["a"].to_numpy(), now["b"].to_numpy(), rounds, first))

    return drawn.select(*names).mapInPandas(run, ", ".join(f"{c} long" for c in ["sid", *groups, "eid"]))


def indices(spark: SparkSession, n: int, s: int, seed: int, samples: int | None = None, sigma: int = 40, mode: str = "reduced", variant: str = "auto") -> DataFrame:
    """(sid, eid) of all samples."""
    rounds = jump_count(n, s, sigma, mode)
    if variant == "joins" or variant == "auto" and s > KERNEL_ROWS:
        drawn = edges(spark, n, s, seed, samples)
        return selected(jumped(reduced(drawn, ["sid"]), ["sid"], rounds), ["sid"], str(n - s)).select("sid", "eid")
    if s > KERNEL_ROWS:
        raise ValueError(f"the kernel takes samples of {KERNEL_ROWS} rows at most")
    b = F.lit(n - s).cast("long") + F.col("i")
    at = sample_slots(spark, sample_count(n, s, samples), s).select("sid", (F.col("slot") + 1).alias("i")).withColumn("b", b)
    return solved(at.withColumn("a", draw_index([F.col("sid"), F.col("i")], F.col("b"), seed, "wor")), s, rounds, [])


def batch(table: DataFrame, s: int, seed: int, samples: int | None = None, n: int | None = None, sigma: int = 40, variant: str = "auto") -> DataFrame:
    """Samples without replacement with their rows; ``n`` is the number of real rows where padding follows them."""
    n = table.count() if n is None else n
    return attach(indices(table.sparkSession, n, s, seed, samples, sigma, variant=variant), table, sample_count(n, s, samples) * s)


def unresolved(paths: DataFrame, by: list[str]) -> int:
    """Edges whose tail could still move: 0 with probability 1 - 2^-sigma after the reduced number of rounds."""
    tails = paths.select(*by, F.col("b").alias("a"), F.col("a").alias("__next"))
    return paths.join(tails, [*by, "a"]).where("__next <> a").count()


def sequential(n: int, s: int, draws: list[int]) -> set[int]:
    """The draws taken one after another: what the graph must equal."""
    kept: set[int] = set()
    for i, a in enumerate(draws, 1):
        kept.add(n - s + i if a in kept else a)
    return kept


def urn(n: int, s: int, draws: list[int]) -> list[int]:
    """Picks by place among what is left: draws[i] in 1..n-i."""
    left = list(range(1, n + 1))
    return [left.pop(d - 1) for d in draws[:s]]


def quadratic(drawn: DataFrame, s: int) -> DataFrame:
    """Baseline without the graph: s sequential steps, each held against all that is kept. For small s."""
    kept = drawn.where("i < 1").select("sid", F.col("a").alias("eid"))
    for step in range(1, s + 1):
        now = drawn.where(F.col("i") == step).select("sid", "a", "b")
        clash = kept.select("sid", F.col("eid").alias("a"), F.lit(True).alias("taken"))
        new = now.join(clash, ["sid", "a"], "left").select("sid", F.when(F.col("taken"), F.col("b")).otherwise(F.col("a")).alias("eid"))
        kept = settled(kept.unionByName(new)) if step % 4 == 0 else kept.unionByName(new)
    return kept
