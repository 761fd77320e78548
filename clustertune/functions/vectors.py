"""Column helpers on ``array<double>`` features, all JVM-side."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

HASH_PRIME = 1_000_003


def hashed(key: Column, seed: int) -> Column:
    """The portable integer hash that orders "random" picks; the same in any SQL engine."""
    return F.pmod(F.pmod(key, F.lit(HASH_PRIME)) * 7919 + seed * 104729 + 12345, F.lit(HASH_PRIME)).cast("long")


def fold_of(key: Column, folds: int) -> Column:
    return F.pmod(hashed(key, 17), F.lit(folds)).cast("int")


def l2_sq(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(l2_sq(a, b))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    return F.try_divide(dot(a, b), norm(a) * norm(b))


def vec_add(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def vec_scale(a: Column, k) -> Column:
    return F.transform(a, lambda x: x * k)


def take_features(a: Column, idx: list[int]) -> Column:
    """The chosen features (0-based), a plain slice where they are a prefix."""
    if list(idx) == list(range(len(idx))):
        return F.slice(a, 1, len(idx))
    return F.array(*[F.get(a, F.lit(i)) for i in idx])


def r6(c: Column) -> Column:
    """Output rounding; turns negative zero into zero."""
    return F.round(c, 6) + F.lit(0.0)
