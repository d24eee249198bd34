"""Synthetic databases: centres, radii and positions of several distributions, all from hashed ids."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_rank.functions.hashing import normal01, uniform01

Uniforms = Callable[[Column, int], Column]


@dataclass(frozen=True)
class Shape:
    """Location, radius and position distribution of a data set, named by three letters."""

    location: str  # U uniform, S skewed toward the origin
    radius: str  # U uniform, G gaussian about the middle of the range
    position: str  # U uniform in the ball, G gaussian about the centre, cut at the ball

    @property
    def name(self) -> str:
        return f"l{self.location}r{self.radius}p{self.position}"


SHAPES = tuple(Shape(a, b, c) for a in "US" for b in "UG" for c in "UG")
SKEW = 0.8


def shape(name: str) -> Shape:
    return {s.name: s for s in SHAPES}[name]


def located(coordinate: Column, location: str, skew: float = SKEW) -> Column:
    """A uniform coordinate as it is, or pulled toward 0."""
    return coordinate if location == "U" else F.pow(coordinate, F.lit(1 / (1 - skew)))


def radii(key: Column, kind: str, rmin: float, rmax: float, spread: str = "sd") -> Column:
    """Radii within [rmin, rmax]; ``spread`` says whether (rmax - rmin) / 5 is a standard deviation or a variance."""
    if kind == "U":
        return F.round(F.lit(rmin) + F.lit(rmax - rmin) * uniform01(key, 9), 9)
    width = (rmax - rmin) / 5
    scale = width if spread == "sd" else width**0.5
    drawn = F.lit((rmin + rmax) / 2) + F.lit(scale) * normal01(key, 9, 19)
    return F.round(F.least(F.greatest(drawn, F.lit(rmin)), F.lit(rmax)), 9)


def sample_positions(regions: DataFrame, d: int, kind: str = "U", per: int = 100, spread: str = "sd") -> DataFrame:
    """object_id, sample_no, pos, mass: ``per`` points of each ball.

    Uniform: a random direction at distance r u**(1/d).  Gaussian: deviation 2r/5 (or
    that variance) a coordinate; points beyond the ball are pulled back to a random
    distance within it along their direction.
    """
    rows = regions.select("object_id", "center", "radius", F.explode(F.sequence(F.lit(1), F.lit(per))).alias("sample_no"))
    key = F.concat(F.col("object_id").cast("string"), F.lit("/"), F.col("sample_no").cast("string"))
    rows = rows.withColumn("z", F.array(*[normal01(key, 100 + j, 200 + j) for j in range(d)])).withColumn("size", F.greatest(F.sqrt(F.aggregate(F.transform("z", lambda x: x * x), F.lit(0.0), lambda a, x: a + x)), F.lit(1e-12)))
    inside = F.pow(uniform01(key, 300), F.lit(1.0 / d))
    if kind == "U":
        length = F.col("radius") * inside
    else:
        scale = F.col("radius") * 0.4 if spread == "sd" else F.sqrt(F.col("radius") * 0.4)
        reach = scale * F.col("size")
        length = F.when(reach <= F.col("radius"), reach).otherwise(F.col("radius") * inside)
    pos = F.zip_with("center", "z", lambda c, z: F.round(c + z / F.col("size") * length, 9))
    return rows.select("object_id", "sample_no", pos.alias("pos"), F.lit(1.0 / per).alias("mass"))


def hashed_regions(ids: DataFrame, d: int, name: str = "lUrUpU", rmin: float = 0.0, rmax: float = 0.03, spread: str = "sd") -> DataFrame:
    """object_id, center, radius over hashed coordinates only."""
    s = shape(name)
    center = F.array(*[F.round(located(uniform01(F.col("object_id"), j + 1), s.location), 9) for j in range(d)])
    return ids.select("object_id", center.alias("center"), radii(F.col("object_id"), s.radius, rmin, rmax, spread).alias("radius"))
