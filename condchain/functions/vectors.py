"""Distances of arrays of numbers, as expressions without user-defined functions."""

from pyspark.sql import Column
from pyspark.sql import functions as F


def _total(parts: Column) -> Column:
    return F.aggregate(parts, F.lit(0.0), lambda total, x: total + x)


def dot(a: Column, b: Column) -> Column:
    """Null if the arrays differ in length or hold a null."""
    return _total(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")))


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(_total(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))))


def cosine(a: Column, b: Column) -> Column:
    """Null where an array is all zeros."""
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def z_score(x: Column, mean: Column, deviation: Column) -> Column:
    """0 where the column doesn't vary."""
    return F.when(deviation > 0, (x - mean) / deviation).otherwise(F.lit(0.0))
