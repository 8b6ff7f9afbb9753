"""Integer mixing that every SQL engine computes alike: all intermediates stay below 2^63."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

P = 2147483647


def mix(i: Column, s: int) -> Column:
    i = i.cast("bigint")
    a = (i * 48271 + s * 69621 + 1) % P
    b = (a * a + s) % P
    return (b * 16807 + s) % P


def uniform(i: Column, s: int, r: int) -> Column:
    """0 .. r-1"""
    return mix(i, s) % r


def bell(i: Column, s: int, r: int) -> Column:
    """Sum of four uniforms, centred."""
    return uniform(i, 10 * s, r) + uniform(i, 10 * s + 1, r) + uniform(i, 10 * s + 2, r) + uniform(i, 10 * s + 3, r) - 2 * r


def order_key(i: Column, seed: int) -> Column:
    """The portable random order of the random initialiser."""
    return F.pmod(i.cast("bigint") * 48271 + seed * 69621, F.lit(P).cast("bigint"))
