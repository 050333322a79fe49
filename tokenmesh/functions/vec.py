"""Vectors in array columns, by built-in functions only."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")))


def axpy(alpha: Column, a: Column, b: Column) -> Column:
    """alpha * a + b."""
    return F.zip_with(a, b, lambda x, y: alpha * x + y)


def norm2(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def mean(vectors: Column, weights: Column) -> Column:
    """Weighted mean of an array of vectors of one length."""
    scaled = F.zip_with(vectors, weights, lambda v, w: F.transform(v, lambda x: x * w))
    first = F.transform(F.element_at(scaled, 1), lambda x: x * 0)
    return F.transform(F.aggregate(scaled, first, lambda s, v: F.zip_with(s, v, lambda x, y: x + y)), lambda x: x / total(weights))


def softmax(z: Column) -> Column:
    e = F.transform(z, lambda x: F.exp(x - F.array_max(z)))
    return F.transform(e, lambda x: x / total(e))


def log_sum_exp(z: Column) -> Column:
    return F.array_max(z) + F.log(total(F.transform(z, lambda x: F.exp(x - F.array_max(z)))))
