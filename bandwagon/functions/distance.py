"""Distances between items and centroids, as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(values: Column, zero: Column) -> Column:
    return F.aggregate(values, zero, lambda s, x: s + x)


def mismatch(left: Column, right: Column) -> Column:
    """Attributes whose values differ, for arrays aligned by attribute; NULL matches NULL."""
    return _sum(F.zip_with(left, right, lambda x, y: F.when(x.eqNullSafe(y), 0).otherwise(1)), F.lit(0))


def mismatch_sparse(left: Column, right: Column, width: Column | int) -> Column:
    """The same for sets of attribute=value tokens of one width."""
    return F.lit(width) - F.size(F.array_intersect(left, right)) if isinstance(width, int) else width - F.size(F.array_intersect(left, right))


def presence_mismatch(left: Column, right: Column) -> Column:
    """For sets of present words: each word of the symmetric difference mismatches once."""
    return F.size(left) + F.size(right) - 2 * F.size(F.array_intersect(left, right))


def squared_distance(left: Column, right: Column) -> Column:
    return _sum(F.zip_with(left, right, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0))


def dot(left: Column, right: Column) -> Column:
    return _sum(F.zip_with(left, right, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0))


def norm(vector: Column) -> Column:
    return F.sqrt(dot(vector, vector))


def cosine(left: Column, right: Column) -> Column:
    return dot(left, right) / (norm(left) * norm(right))
