"""Min-wise vectors of sets and what they estimate (M9).

A vector holds, for each of m linear hashes, the least value over a set. The
share of equal coordinates of two vectors estimates resemblance; with the set
sizes it gives intersection and containment. Sizes can be estimated as well.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hashing import PRIME, coefficients, linear


def build_synopses(sets: DataFrame, perms: int = 64, seed: int = 42, keys: tuple[str, ...] = ("peer_id", "kind"), element: str = "page_id") -> DataFrame:
    """keys, n, mins of sets(keys, element) of distinct elements.

    One aggregation with a partial min for each permutation: tasks combine before
    the shuffle, which then carries one row of ``perms`` numbers a set and task.
    """
    least = [F.min(linear(F.col(element), a, b)).alias(f"m{i}") for i, (a, b) in enumerate(coefficients(perms, seed))]
    grouped = sets.groupBy(*keys).agg(F.count("*").alias("n"), *least)
    return grouped.select(*keys, "n", F.array(*[F.col(f"m{i}") for i in range(perms)]).alias("mins"))


def est_cardinality(mins: Column, prime: int = PRIME) -> Column:
    """Size of the set from the mean of its minima."""
    total = F.aggregate(mins, F.lit(0).cast("double"), lambda s, x: s + x)
    return F.when(F.size(mins) > 0, F.size(mins) * F.lit(float(prime)) / total - 1).otherwise(0.0)


def est_resemblance(a: Column, b: Column) -> Column:
    """Share of equal coordinates; 0 where a set is empty."""
    equal = F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + F.coalesce(x, F.lit(0)))
    return F.coalesce(equal / F.size(a), F.lit(0.0))


def est_overlap(a: Column, n_a: Column, b: Column, n_b: Column) -> Column:
    """Elements in both sets."""
    m = est_resemblance(a, b)
    return m * (n_a + n_b) / (1 + m)


def est_containment(a: Column, n_a: Column, b: Column, n_b: Column) -> Column:
    """Share of the second set that is in the first, within 0 and 1."""
    return F.when(n_b > 0, F.least(F.lit(1.0), est_overlap(a, n_a, b, n_b) / n_b)).otherwise(0.0)


MAX_PAIRS = 10**10  # rows that exact_overlap lets a join make


def exact_overlap(sets: DataFrame, keys: tuple[str, ...] = ("peer_id",), element: str = "page_id") -> DataFrame:
    """Both keys and the number of common elements of each pair of different sets that have any.

    A page that all P owners hold costs P^2 rows; more than MAX_PAIRS in all are
    an error: use vectors then.
    """
    made = sets.groupBy(element).agg(F.count("*").alias("n")).agg(F.sum(F.col("n") * F.col("n"))).first()[0] or 0
    if made > MAX_PAIRS:
        raise ValueError(f"{made} pairs of sets share elements")
    a, b = (sets.select(*[F.col(k).alias(f"{k}_{s}") for k in keys], F.col(element)) for s in ("a", "b"))
    names = [f"{k}_{s}" for s in ("a", "b") for k in keys]
    differ = F.struct(*[f"{k}_a" for k in keys]) != F.struct(*[f"{k}_b" for k in keys])
    return a.join(b, element).where(differ).groupBy(*names).agg(F.count("*").alias("overlap"))
