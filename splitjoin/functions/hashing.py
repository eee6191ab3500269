"""Hashes of join keys: a portable integer mixer for ledgers and tests, xxhash64 for large runs."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType, StructType

#: Fixed values of the portable mixer: the modulus and the multipliers.
P = 2147483647
MULTIPLIERS = (48271, 69621, 39373, 16807, 40692, 1103515245, 630360016, 742938285, 950706376, 1226874159, 62089911, 1343714438)

#: What each seed is for.
SELECT_SEED, PLACE_SEED, ROUTE_SEED, FILTER_SEED = 3, 5, 7, 9
PASS_SEEDS = (7, 8, 10, 11, 4, 2, 1, 0)


def mix(key: Column | str, seed: int = ROUTE_SEED) -> Column:
    """A number in [0, P) from a key >= 0; three rounds, one of them a square, so that selections by the hash spread over the keys."""
    k = F.pmod((F.col(key) if isinstance(key, str) else key).cast("long"), F.lit(P))
    a, b, c = (MULTIPLIERS[(seed + i) % 12] for i in (0, 5, 3))
    first = (k * a + (seed + 1) * 7919) % P
    second = (first * first + (k * b) % P) % P
    return (second * c + (seed + 1) * 104729) % P


def fast(*keys: Column | str, seed: int = ROUTE_SEED) -> Column:
    """A number in [0, P) from one key or several, of any type."""
    return F.pmod(F.xxhash64(F.lit(seed), *keys), F.lit(P))


def hashed(key: Column | str, seed: int = ROUTE_SEED, kind: str = "mix") -> Column:
    if kind not in ("mix", "fast"):
        raise ValueError(f"no hash named {kind!r}")
    return mix(key, seed) if kind == "mix" else fast(key, seed=seed)


def hash_band(h: Column, bands: int) -> Column:
    """Which of ``bands`` equal ranges of hash values."""
    return F.floor(h * bands / F.lit(P)).cast("int")


def key_hash(schema: StructType, on: list[str], seed: int = ROUTE_SEED, kind: str = "mix") -> Column:
    """Hash of a join key: the portable mixer for one whole-number column, else xxhash64 over all columns. Null keys hash to 0."""
    whole = len(on) == 1 and isinstance(schema[on[0]].dataType, IntegralType)
    h = mix(on[0], seed) if kind == "mix" and whole else fast(*on, seed=seed)
    return F.when(F.greatest(*[F.col(c).isNull().cast("int") for c in on], F.lit(0)) == 1, F.lit(0)).otherwise(h).cast("long")
