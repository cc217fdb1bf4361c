"""Pseudo-random draws as pure functions of seed, level and vertex, equal in any SQL engine."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 60


def text_draw(text: Column) -> Column:
    """The first 15 hex digits of the md5 of ``text``, as a number below 2**60."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def vertex_draw(kind: str, seed: int, level: int, vertex: Column) -> Column:
    return text_draw(F.concat(F.lit(f"{kind}:{seed}:{level}:"), vertex.cast("string")))


def unit(draw: Column) -> Column:
    """A draw as a number above 0, at most 1."""
    return (draw.cast("double") + F.lit(1.0)) / F.lit(float(1 << BITS))


def exponential_density(x: Column, rate: float) -> Column:
    return F.when(x >= 0, F.lit(rate) * F.exp(-F.lit(rate) * x)).otherwise(F.lit(0.0))
