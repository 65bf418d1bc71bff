"""Similarity of two windows, and distance for it."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def _col(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x


def dot(x: str | Column, y: str | Column) -> Column:
    return F.aggregate(F.zip_with(_col(x), _col(y), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def mean(x: str | Column) -> Column:
    return F.aggregate(_col(x), F.lit(0.0), lambda s, v: s + v) / F.size(_col(x))


def pearson(x: str | Column, y: str | Column) -> Column:
    """From the definition, on raw windows."""
    mx, my = mean(x), mean(y)
    xy = F.aggregate(F.zip_with(_col(x), _col(y), lambda a, b: (a - mx) * (b - my)), F.lit(0.0), lambda s, v: s + v)
    xx = F.aggregate(_col(x), F.lit(0.0), lambda s, v: s + (v - mx) * (v - mx))
    yy = F.aggregate(_col(y), F.lit(0.0), lambda s, v: s + (v - my) * (v - my))
    return xy / F.sqrt(xx * yy)


def euclid(x: str | Column, y: str | Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(_col(x), _col(y), lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v))


def jaccard(x: str | Column, y: str | Column) -> Column:
    """Extended to real vectors."""
    xy = dot(x, y)
    return xy / (dot(x, x) + dot(y, y) - xy)


def rho_to_dist(rho: Column) -> Column:
    return F.sqrt(F.greatest(F.lit(0.0), 2 * (1 - rho)))


def dist_to_rho(dist: Column) -> Column:
    return 1 - dist * dist / 2


def delta(eps: float) -> float:
    """The radius of unit windows for a threshold."""
    return math.sqrt(2 * (1 - eps))


def jaccard_cosine(eps: float) -> float:
    """A cosine that any pair with extended Jaccard of eps or more has."""
    return 2 * eps / (1 + eps)
