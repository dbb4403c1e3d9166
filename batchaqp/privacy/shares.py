"""Two servers, modelled functionally: private columns are held as two parts whose XOR is the value.

XOR and moves act on parts. Anything else goes through ``ideal``, which recombines, computes and shares anew, in one trusted process.
This shows data flow and shapes; it is not a cryptographic protocol and hides nothing from the cluster that runs it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..rng import random_key


def _pad(keys: list[Column], seed: int, stream: str) -> Column:
    """64 random bits, each as likely 0 as 1: two times 32 bits of a digest."""
    digest = random_key(keys, seed, f"pad|{stream}")
    high, low = (F.conv(F.substring(digest, at, 8), 16, 10).cast("long") for at in (1, 9))
    return F.shiftleft(high, 32).bitwiseXOR(low)


def share(df: DataFrame, columns: list[str], keys: list[str], seed: int) -> DataFrame:
    """Each column v becomes v__0 and v__1; one part alone is a random pad."""
    out = df
    for c in columns:
        pad = _pad([F.col(k) for k in keys], seed, c)
        out = out.withColumn(f"{c}__0", pad).withColumn(f"{c}__1", F.col(c).cast("long").bitwiseXOR(F.col(f"{c}__0"))).drop(c)
    return out


def reveal(df: DataFrame, columns: list[str]) -> DataFrame:
    out = df
    for c in columns:
        out = out.withColumn(c, F.col(f"{c}__0").bitwiseXOR(F.col(f"{c}__1"))).drop(f"{c}__0", f"{c}__1")
    return out


def share_xor(df: DataFrame, a: str, b: str, out: str) -> DataFrame:
    """XOR of two shared values, each server on its own part."""
    for k in (0, 1):
        df = df.withColumn(f"{out}__{k}", F.col(f"{a}__{k}").bitwiseXOR(F.col(f"{b}__{k}")))
    return df


def triples(df: DataFrame, keys: list[str], seed: int) -> DataFrame:
    """Shares of random a, b and of c = a AND b, made offline."""
    ks = [F.col(k) for k in keys]
    made = df.withColumn("a", _pad(ks, seed, "ta")).withColumn("b", _pad(ks, seed, "tb")).withColumn("c", F.col("a").bitwiseAND(F.col("b")))
    return share(made, ["a", "b", "c"], keys, seed)


class SharedLane:
    """The two servers' parts of a table, each by its id."""

    def __init__(self, server0: DataFrame, server1: DataFrame, key: str = "eid"):
        self.server0, self.server1, self.key = server0, server1, key

    @classmethod
    def of(cls, df: DataFrame, columns: list[str], key: str, seed: int) -> SharedLane:
        shared = share(df, columns, [key], seed)
        return cls(*(shared.select(key, *[F.col(f"{c}__{k}").alias(c) for c in columns]) for k in (0, 1)), key)

    def ideal(self, compute: Callable[[DataFrame], DataFrame]) -> DataFrame:
        """What the servers' protocol would compute on the recombined values."""
        columns = [c for c in self.server0.columns if c != self.key]
        both = self.server0.alias("x").join(self.server1.alias("y"), self.key)
        return compute(both.select(self.key, *[F.col(f"x.{c}").bitwiseXOR(F.col(f"y.{c}")).alias(c) for c in columns]))
