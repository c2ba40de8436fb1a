"""Similarities of two profiles as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _set_size(a: Column, distinct: bool) -> Column:
    return F.size(a) if distinct else F.size(F.array_distinct(a))


def jaccard(a: Column, b: Column, distinct: bool = False) -> Column:
    """Shared over all distinct tokens; 0 for two empty sets. distinct: both hold no token twice, so nothing is removed first."""
    both = F.size(F.array_intersect(a, b))
    all_ = _set_size(a, distinct) + _set_size(b, distinct) - both
    return F.when(all_ > 0, both / all_).otherwise(F.lit(0.0))


def containment(a: Column, b: Column, distinct: bool = False) -> Column:
    """Share of b's distinct tokens that a has."""
    n = _set_size(b, distinct)
    return F.when(n > 0, F.size(F.array_intersect(a, b)) / n).otherwise(F.lit(0.0))


def cosine(a: Column, b: Column) -> Column:
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    n = norm(a) * norm(b)
    return F.when(n > 0, dot / n).otherwise(F.lit(0.0))


def edit(a: Column, b: Column) -> Column:
    """1 - edit distance / longer length."""
    n = F.greatest(F.length(a), F.length(b))
    return F.when(n > 0, 1 - F.levenshtein(a, b) / n).otherwise(F.lit(1.0))


def exact(a: Column, b: Column) -> Column:
    return F.when(a.eqNullSafe(b), 1.0).otherwise(0.0)


def probability(score: Column, threshold: float = 0.5, slope: float = 10.0) -> Column:
    """A score turned into a probability that is one half at the threshold."""
    return 1 / (1 + F.exp(-slope * (score - threshold)))
