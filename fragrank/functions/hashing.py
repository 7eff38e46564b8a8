"""Seeded linear hashes that Spark and DuckDB compute alike."""

from __future__ import annotations

import random

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2**31 - 1


def coefficients(n: int, seed: int = 42) -> list[tuple[int, int]]:
    """(a, b) of n linear hashes a x + b mod PRIME; random, a at least 1."""
    draw = random.Random(seed)
    return [(draw.randrange(1, PRIME), draw.randrange(PRIME)) for _ in range(n)]


def linear(x: Column, a: int, b: int, prime: int = PRIME) -> Column:
    """(a x + b) mod prime of a whole number; x is reduced first, so nothing overflows."""
    return F.pmod(F.lit(a).cast("long") * F.pmod(x.cast("long"), F.lit(prime).cast("long")) + F.lit(b).cast("long"), F.lit(prime).cast("long"))


def linear_sql(x: str, a: int, b: int, prime: int = PRIME) -> str:
    return f"(({a}::bigint * (({x}) % {prime}) + {b}::bigint) % {prime})"


def seeded(seed: int) -> tuple[int, int]:
    """The coefficients that a seed names."""
    return coefficients(1, seed)[0]


def coin(x: Column, seed: int, parts: int = 2) -> Column:
    """A number below ``parts`` that x and the seed decide."""
    return F.pmod(linear(x, *seeded(seed)), F.lit(parts).cast("long"))


def coin_sql(x: str, seed: int, parts: int = 2) -> str:
    return f"({linear_sql(x, *seeded(seed))} % {parts})"


def url_key(url: Column) -> Column:
    """Integer key of a url in the hashes' range."""
    return F.pmod(F.xxhash64(url), F.lit(PRIME).cast("long"))
