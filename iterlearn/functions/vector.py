"""Dense and sparse vector expressions that stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def total(x) -> Column:
    return F.aggregate(_c(x), F.lit(0.0), lambda a, v: a + v)


def dot(a, b) -> Column:
    return total(F.zip_with(_c(a), _c(b), lambda x, y: x * y))


def norm(a) -> Column:
    return F.sqrt(dot(a, a))


def sqdist(a, b) -> Column:
    """Squared distance, coordinate by coordinate (the interpreted counterpart of the matrix kernel)."""
    return total(F.zip_with(_c(a), _c(b), lambda x, y: (x - y) * (x - y)))


def cosine(a, b) -> Column:
    return dot(a, b) / (norm(a) * norm(b))


def axpy(alpha, x, y) -> Column:
    """alpha * x + y."""
    return F.zip_with(_c(x), _c(y), lambda p, q: p * alpha + q)


def sparse_dot(a, b) -> Column:
    """Dot product of two maps from index to value."""
    both = F.map_zip_with(_c(a), _c(b), lambda _, x, y: F.coalesce(x, F.lit(0.0)) * F.coalesce(y, F.lit(0.0)))
    return total(F.map_values(both))


def seeded(key, d, scale: float = 1.0, shift: float = 0.1) -> Column:
    """Deterministic start value of coordinate d of row ``key``: the same integers in any SQL engine."""
    return ((_c(key) * 7919 + _c(d) * 104729) % 1009) / F.lit(1009.0) * scale + shift
