"""Counter-based randomness: a draw is a function of (seed, stream, key), so task retries and repartitioning can't change it.

Two 60-bit halves of an md5 digest give 120 random bits, so the modulo bias of an index below 2^60 is under 2^-60.
Each function has a DuckDB twin, which the oracles use.
"""

from __future__ import annotations

import secrets

from pyspark.sql import Column
from pyspark.sql import functions as F

HALF = 1 << 60


def _digest(keys: list[Column], seed: int, stream: str) -> Column:
    return F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit(stream), *[k.cast("string") for k in keys]))


def _half(digest: Column, start: int) -> Column:
    return F.conv(F.substring(digest, start, 15), 16, 10).cast("long")


def draw_index(keys: list[Column], upper: Column | int, seed: int, stream: str) -> Column:
    """Uniform integer in 1..upper. Known small bounds stay in 64-bit arithmetic, others use DECIMAL(38, 0)."""
    digest = _digest(keys, seed, stream)
    high, low = _half(digest, 1), _half(digest, 16)
    if isinstance(upper, int) and upper < 1 << 31:
        x = F.lit(upper).cast("long")
        return (high % x * F.lit(HALF % upper).cast("long") + low % x) % x + 1
    x = (F.lit(upper) if isinstance(upper, int) else upper).cast("long")
    wide = "decimal(19,0)"
    product = (high % x).cast(wide) * (F.lit(HALF).cast("long") % x).cast(wide) + (low % x).cast(wide)
    return (product.cast("decimal(38,0)") % x.cast("decimal(38,0)")).cast("long") + 1


def random_key(keys: list[Column], seed: int, stream: str = "key") -> Column:
    """128-bit sort key as text; break ties by the key columns."""
    return _digest(keys, seed, stream)


def uniform01(keys: list[Column], seed: int, stream: str) -> Column:
    """Uniform in the open interval (0, 1)."""
    return (_half(_digest(keys, seed, stream), 1).cast("double") + 0.5) / float(HALF)


def fresh_seed() -> int:
    """Seed for releases: from the operating system, never logged."""
    return secrets.randbits(62)


def digest_sql(keys: list[str], seed: int, stream: str) -> str:
    return f"md5(concat_ws('|', '{seed}', '{stream}', {', '.join(f'({k})::VARCHAR' for k in keys)}))"


def draw_sql(keys: list[str], upper: str, seed: int, stream: str) -> str:
    m = digest_sql(keys, seed, stream)
    high, low = (f"('0x' || substr({m}, {start}, 15))::BIGINT::HUGEINT" for start in (1, 16))
    return f"((({high} % ({upper})) * ({HALF}::HUGEINT % ({upper})) + {low} % ({upper})) % ({upper}) + 1)::BIGINT"


def uniform_sql(keys: list[str], seed: int, stream: str) -> str:
    return f"((('0x' || substr({digest_sql(keys, seed, stream)}, 1, 15))::BIGINT::DOUBLE + 0.5) / {HALF}.0::DOUBLE)"
