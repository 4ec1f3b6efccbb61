"""Column expressions that the operators share; all of them stay inside Spark's own expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

MISSING_POLICIES = ("expected", "coin", "as_value")


def pair_disagrees(a_u: Column, a_v: Column, b_u: Column, b_v: Column) -> Column:
    """1 where exactly one of two clusterings keeps the objects u and v together, else 0 (M1)."""
    return ((a_u == a_v) != (b_u == b_v)).cast("int")


def slot_distance(u: Column, v: Column, policy: str = "expected", coin: Column | None = None) -> Column:
    """Twice the distance of one input: 2 apart, 0 together; a missing slot counts 1 (expected), a coin's 0 or 2, or is a value."""
    if policy == "as_value":
        return F.when(u.eqNullSafe(v), 0).otherwise(2)
    missing = F.lit(1) if policy == "expected" else coin
    return F.when(u.isNull() | v.isNull(), missing).when(u == v, 0).otherwise(2)


def pair_numerator(left: str, right: str, sources: Sequence[str], weights: Sequence[int], policy: str = "expected", seed: int = 0, ids: tuple[Column, Column] | None = None) -> Column:
    """Numerator of X(u, v) over 2 * sum of weights, for the aliases left and right of two label tables."""
    total = F.lit(0).cast("long")
    for s, w in zip(sources, weights, strict=True):
        coin = None
        if policy == "coin":
            assert ids is not None, "the coin policy needs ids"
            coin = (2 * F.pmod(F.xxhash64(F.lit(seed), F.lit(s), F.least(*ids), F.greatest(*ids)), F.lit(2))).cast("int")
        total = total + slot_distance(F.col(f"{left}.{s}"), F.col(f"{right}.{s}"), policy, coin) * F.lit(w)
    return total


def pairs_of(n: Column) -> Column:
    """n choose 2 as DECIMAL(38,0): a BIGINT overflows at about four thousand million objects."""
    n = n.cast("decimal(19,0)")
    return (n * (n - 1) / 2).cast("decimal(38,0)")


def square(n: Column) -> Column:
    n = n.cast("decimal(19,0)")
    return (n * n).cast("decimal(38,0)")
