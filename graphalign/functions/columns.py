"""Column expressions of the methods."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The widths of groups of lanes.
WIDTHS = (8, 16, 32, 64, 128, 256, 512)


def doubles(v: Column) -> Column:
    return v.cast("array<double>")


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(doubles(a), doubles(b), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    norm = F.sqrt(dot(a, a) * dot(b, b))
    return F.when(norm > 0, dot(a, b) / norm).otherwise(F.lit(0.0))


def unit_vector(v: Column) -> Column:
    """A vector at length one; the zero vector stays."""
    norm = F.sqrt(dot(v, v))
    return F.transform(doubles(v), lambda x: F.when(norm > 0, x / norm).otherwise(F.lit(0.0)))


def dyadic(w: Column, bits: int = 10) -> Column:
    """A weight on a grid of powers of two, on which sums and damping by halves are exact."""
    return F.round(w * (1 << bits)) / (1 << bits)


def bounded(beta: float, s: Column) -> Column:
    """A pair message: beta plus the transposed state, kept within 0 and beta."""
    return F.greatest(F.lit(0.0), F.least(F.lit(float(beta)), F.lit(float(beta)) + s))


def damped(new: Column, old: Column, g: float) -> Column:
    return F.lit(g) * new + F.lit(1.0 - g) * old


def width_of(degree: Column, widths=WIDTHS) -> Column:
    """The narrowest width that holds a degree; the widest beyond that."""
    out = F.lit(widths[-1])
    for w in reversed(widths[:-1]):
        out = F.when(degree <= w, F.lit(w)).otherwise(out)
    return out


def affine(u: Column, n: int, shift: int = 7) -> Column:
    """The vertex that a permutation of 0..n-1 sends u to, by arithmetic on the id alone."""
    return F.pmod(u * factor(n) + shift, F.lit(n)).cast("long")


def factor(n: int) -> int:
    """The smallest number from the golden part of n on that has no divisor in common with n."""
    from math import gcd

    a = max(1, int(0.618 * n))
    while gcd(a, n) != 1:
        a += 1
    return a
