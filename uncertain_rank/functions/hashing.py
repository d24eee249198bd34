"""Portable pseudo-random numbers: the same in any engine that has MD5."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform01(key: Column, stream: Column | int | str) -> Column:
    """A number in [0, 1) from the first 32 bits of md5(key:stream)."""
    stream = stream if isinstance(stream, Column) else F.lit(str(stream))
    digits = F.substring(F.md5(F.concat(key.cast("string"), F.lit(":"), stream.cast("string")).cast("binary")), 1, 8)
    return F.conv(digits, 16, 10).cast("long") / F.lit(4294967296.0)


def normal01(key: Column, stream: Column | int, second: Column | int) -> Column:
    """A standard normal number from two streams."""
    u = F.greatest(uniform01(key, stream), F.lit(1e-12))
    return F.sqrt(F.lit(-2.0) * F.log(u)) * F.cos(F.lit(6.283185307179586) * uniform01(key, second))
