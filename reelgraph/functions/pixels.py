"""Column expressions on pixel grids (arrays of integers) and codes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def grid_sum(px: Column) -> Column:
    return F.aggregate(px, F.lit(0).cast("long"), lambda a, v: a + v)


def abs_difference(px: Column, before: Column) -> Column:
    return grid_sum(F.zip_with(px, before, lambda x, y: F.abs(x - y).cast("long")))


def gamma_bits(delta: Column) -> Column:
    """Length of the Elias gamma code of the zigzag of delta, plus one."""
    zigzag = F.when(delta >= 0, 2 * delta).otherwise(-2 * delta - 1)
    return 2 * F.length(F.bin(zigzag + 1)) - 1


def encoded_bits(px: Column, before: Column) -> Column:
    """8 bits a cell for a keyframe (before is null), else gamma-coded differences."""
    return F.when(before.isNull(), F.size(px) * 8).otherwise(F.aggregate(F.zip_with(px, before, lambda x, y: gamma_bits(x - y)), F.lit(0), lambda a, v: a + v)).cast("long")


def luma(r: Column, g: Column, b: Column) -> Column:
    """Integer luma with the public standard weights."""
    return div(299 * r + 587 * g + 114 * b, 1000)


def clamp(v: Column) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(255), v))


def cosine(a: Column, b: Column) -> Column:
    def dot(x: Column, y: Column) -> Column:
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda acc, v: acc + v)

    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def jitter(run: Column, ident: Column) -> Column:
    """Portable stand-in for chance: a hash below 2**31 of run and id. Both are taken
    modulo 2**31 first, so that no product leaves 64 bits, whatever the id."""
    below = lambda c: F.pmod(c.cast("long"), F.lit(2147483648))
    return below(below(ident) * F.lit(2654435761 % 2147483648) + below(run) * F.lit(40503))


def div(a: Column, b) -> Column:
    """Integer division of non-negative longs."""
    b = b if isinstance(b, Column) else F.lit(b)
    return F.call_function("div", a.cast("long"), b.cast("long"))
