"""Similarity of vectors held as arrays of doubles."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    """Cosine, at most 1; 0 if either vector is zero."""
    norms = F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))
    return F.when(norms == 0, F.lit(0.0)).otherwise(F.least(F.lit(1.0), dot(a, b) / F.nullif(norms, F.lit(0.0))))


def cosine_masked(a: Column, b: Column, first: Column) -> Column:
    """Cosine over positions from ``first`` (0-based) on: a new template is judged on what it has."""
    tail = lambda x: F.slice(x, first + 1, F.greatest(F.lit(0), F.size(x) - first))
    return cosine(tail(a), tail(b))


def distance(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))
