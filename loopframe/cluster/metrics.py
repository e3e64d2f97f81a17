"""Distances between coordinate expressions, as plain column arithmetic (no power function: products are bit-stable)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, parts)


def squared(a: list[Column], b: list[Column]) -> Column:
    return _sum([(x - y) * (x - y) for x, y in zip(a, b, strict=True)])


def manhattan(a: list[Column], b: list[Column]) -> Column:
    return _sum([F.abs(x - y) for x, y in zip(a, b, strict=True)])


def chebyshev(a: list[Column], b: list[Column]) -> Column:
    parts = [F.abs(x - y) for x, y in zip(a, b, strict=True)]
    return F.greatest(*parts) if len(parts) > 1 else parts[0]


def cosine(a: list[Column], b: list[Column]) -> Column:
    dot = _sum([x * y for x, y in zip(a, b, strict=True)])
    return F.lit(1.0) - dot / F.sqrt(_sum([x * x for x in a]) * _sum([y * y for y in b]))


#: What orders pairs by distance: for Euclid the square, which needs no root.
METRICS = {"euclidean": squared, "manhattan": manhattan, "chebyshev": chebyshev, "cosine": cosine}


def vector_squared(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def vector_cosine(a: Column, b: Column) -> Column:
    def dot(p, q):
        return F.aggregate(F.zip_with(p, q, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)

    return F.lit(1.0) - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


VECTOR_METRICS = {"euclidean": vector_squared, "cosine": vector_cosine}
