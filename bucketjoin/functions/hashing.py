"""Hash values of join keys, and ranges of them, as plain Catalyst expressions."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

__all__ = ["DOMAIN", "portable_hash", "wide_hash", "hash_of", "register"]

DOMAIN = 1 << 32
# Multiplier and offset of each seed (odd multipliers below 3e9, offsets below 2**24).
_SEEDS = {0: (2654435761, 0), 1: (2246822519, 40503), 2: (1597334677, 7919)}


def portable_hash(key: Column, seed: int = 0) -> Column:
    """Multiplicative hash of an integer key in [0, 2**32); any SQL engine can repeat it."""
    a, c = _SEEDS[seed]
    return ((F.pmod(key.cast("long"), F.lit(1 << 31)) + F.lit(c)) * F.lit(a)) % F.lit(DOMAIN)


def wide_hash(keys: list[Column], seed: int = 0) -> Column:
    """Upper 32 bits of the 64-bit hash of any atomic keys."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), *keys), 32)


def hash_of(keys: list[Column], kind: str = "wide", seed: int = 0) -> Column:
    """Hash value by kind: ``wide``, ``portable`` or ``identity`` (the key itself, for skew tests)."""
    if kind == "wide":
        return wide_hash(keys, seed)
    if len(keys) != 1:
        raise ValueError(f"{kind} hashing takes one key")
    return portable_hash(keys[0], seed) if kind == "portable" else F.pmod(keys[0].cast("long"), F.lit(DOMAIN))


def register(spark: SparkSession) -> None:
    """Make ``portable_hash(k)`` and ``bucket_of(h, n)`` available to SQL; Catalyst inlines both."""
    a, c = _SEEDS[0]
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION portable_hash(k BIGINT) RETURNS BIGINT RETURN ((pmod(k, 2147483648L) + {c}L) * {a}L) % {DOMAIN}L")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION bucket_of(h BIGINT, n INT) RETURNS INT RETURN CAST((h * n) div {DOMAIN}L AS INT)")
