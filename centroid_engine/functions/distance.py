"""Distances between a point's columns and a centroid's numbers, summed in order of the dimensions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def _cols(xs: Sequence) -> list[Column]:
    return [x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(float(x)) for x in xs]


def euclid2(xs: Sequence, cs: Sequence) -> Column:
    """Squared Euclidean distance as a DOUBLE: what assignment ranks by. Products, never pow, so that SQL twins agree."""
    total = None
    for x, c in zip(_cols(xs), _cols(cs), strict=True):
        step = (x - c) * (x - c)
        total = step if total is None else total + step
    return total.cast("double")


def euclid(xs: Sequence, cs: Sequence) -> Column:
    return F.sqrt(euclid2(xs, cs))


def manhattan(xs: Sequence, cs: Sequence) -> Column:
    total = None
    for x, c in zip(_cols(xs), _cols(cs), strict=True):
        total = F.abs(x - c) if total is None else total + F.abs(x - c)
    return total.cast("double")


def cosine(xs: Sequence, cs: Sequence) -> Column:
    """1 - cosine similarity; null if either side is all zero."""
    a, b = _cols(xs), _cols(cs)
    dot = sum((x * c for x, c in zip(a[1:], b[1:], strict=True)), a[0] * b[0])
    n1, n2 = (sum((x * x for x in s[1:]), s[0] * s[0]) for s in (a, b))
    return F.when((n1 > 0) & (n2 > 0), 1.0 - dot / (F.sqrt(n1) * F.sqrt(n2)))


DISTANCES = {"euclid2": euclid2, "euclid": euclid, "manhattan": manhattan, "cosine": cosine}
