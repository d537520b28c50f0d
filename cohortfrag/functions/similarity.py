"""Similarities in [0, 1]."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F


def from_path_len(path_len: Column | str) -> Column:
    """1 / (edges + 1); 0 where there is no path."""
    p = F.col(path_len) if isinstance(path_len, str) else path_len
    return F.coalesce(F.lit(1.0) / (p + 1), F.lit(0.0))


def radius(alpha: float | str) -> int:
    """Most edges that a similarity of at least alpha allows; -1 if not even equality does. Exact on the literal's digits."""
    a = Fraction(str(alpha))
    if a <= 0:
        return 1 << 30
    return int(1 / a) - 1 if a <= 1 else -1


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda u, v: u.cast("double") * v.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def cosine_similarity(a: Column, b: Column) -> Column:
    """Cosine scaled to [0, 1]."""
    return (cosine(a, b) + 1) / 2


def numeric_similarity(a: Column, b: Column, spread: float) -> Column:
    """1 - |a - b| / spread, not below 0."""
    return F.greatest(F.lit(0.0), 1 - F.abs(a - b) / F.lit(float(spread)))


def set_similarity(a: Column, b: Column) -> Column:
    """Mean of the shares of each set that the other one has; two empty sets are alike."""
    both = F.size(F.array_intersect(a, b))
    share = lambda x: F.when(F.size(x) == 0, F.when(F.size(a) + F.size(b) == 0, 1.0).otherwise(0.0)).otherwise(both / F.size(x))
    return (share(a) + share(b)) / 2


def weighted(parts: list[tuple[Column, float]]) -> Column:
    """Weighted mean of similarities; parts that are null are left out with their weight."""
    total = sum((F.coalesce(c, F.lit(0.0)) * w for c, w in parts), F.lit(0.0))
    weight = sum((F.when(c.isNotNull(), F.lit(float(w))).otherwise(0.0) for c, w in parts), F.lit(0.0))
    return F.try_divide(total, weight)
