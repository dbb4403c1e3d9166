"""Offline stage: denormalise, number, and fill a pool with batches of each kind that queries will ask for."""

from __future__ import annotations

from pyspark.sql import DataFrame

from .pool import SamplePool, rung_for
from .primitives.movement import pk_join, repeated_keys
from .primitives.rank import ranked
from .rng import fresh_seed
from .sampling import batches, stratified, without_replacement


def denormalise(fact: DataFrame, dims: list[tuple[DataFrame, str]], check: bool = True) -> DataFrame:
    """``fact`` with each (table, key) attached by its key: as many rows as fact. Small tables are broadcast by their statistics."""
    out = fact
    for dim, key in dims:
        if check and repeated_keys(dim, key):
            raise ValueError(f"{key} is no key")
        out = pk_join(dim, out, key, pad=False)
    return out


def prepare(pool: SamplePool, table: DataFrame, order: list[str], s: int, strata: list[tuple[str, ...]] = (), samples: int | None = None, seed: int | None = None, kinds: tuple[str, ...] = ("without",), policy: str = "threshold") -> list[str]:
    """Adds batches of size s over ``table`` to the pool: one for each kind, and a stratified one for each grouping."""
    seed = fresh_seed() if seed is None else seed
    n, made = table.count(), []
    numbered = table if "eid" in table.columns or not kinds else ranked(table, order)
    for kind in kinds:
        build = {"without": without_replacement.batch, "with": batches.replacement_batch}.get(kind)
        rows = batches.shuffle_batch(numbered, s, seed, n) if kind == "shuffle" else build(numbered, s, seed, samples, n)
        made.append(pool.add(kind, rows, n, s, seed=seed))
    for keys in strata:
        rows, alloc = stratified.batch(table, list(keys), order, s, seed, policy, samples)
        made.append(pool.add("stratified", rows, n, s, keys, alloc, seed=seed))
    return made


def build_ladder(pool: SamplePool, table: DataFrame, order: list[str], smallest: int, largest: int, samples: int | None = None, seed: int | None = None) -> dict[int, str]:
    """A without-replacement batch for each power of two between the sizes' rungs: rung -> batch."""
    return {r: prepare(pool, table, order, 1 << r, samples=samples, seed=None if seed is None else seed + r)[0] for r in range(rung_for(smallest), rung_for(largest) + 1)}


def refill(pool: SamplePool, table: DataFrame, order: list[str], **how) -> list[str]:
    """New batches with a fresh seed, then spent ones go: old files are deleted only when the new are in place."""
    made = prepare(pool, table, order, **how)
    pool.drop_spent()
    return made
