"""Complex arithmetic on (re, im) pairs of columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

Complex = tuple[Column, Column]


def times(u: complex, re: Column, im: Column) -> Complex:
    """A constant times a value; zero parts leave no term behind."""

    def term(a: float, x: Column) -> Column | None:
        return None if a == 0 else x if a == 1 else a * x

    def total(*parts: Column | None) -> Column:
        have = [p for p in parts if p is not None]
        return sum(have[1:], have[0]) if have else F.lit(0.0)

    return total(term(u.real, re), term(-u.imag, im)), total(term(u.real, im), term(u.imag, re))


def mul(a: Complex, b: Complex) -> Complex:
    return a[0] * b[0] - a[1] * b[1], a[0] * b[1] + a[1] * b[0]


def abs2(re: Column, im: Column) -> Column:
    return re * re + im * im


def arg(re: Column, im: Column) -> Column:
    return F.atan2(im, re)
