"""Arithmetic on ARRAY<DOUBLE>; with a known dimension it unrolls to plain arithmetic."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dot(a: Column, b: Column, d: int | None = None) -> Column:
    if d:
        out = a[0] * b[0]
        for j in range(1, d):
            out = out + a[j] * b[j]
        return out
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def norm(a: Column, d: int | None = None) -> Column:
    return F.sqrt(dot(a, a, d))


def shifted(a: Column, by: Column) -> Column:
    return F.transform(a, lambda x: x + by)


def box_corner(lo: Column, hi: Column, w: Column, largest: bool) -> Column:
    """Largest (least) value of w . x over a box."""
    pick = F.greatest if largest else F.least
    terms = F.zip_with(F.arrays_zip(lo.alias("lo"), hi.alias("hi")), w, lambda b, v: pick(b["lo"] * v, b["hi"] * v))
    return F.aggregate(terms, F.lit(0.0), lambda s, x: s + x)
