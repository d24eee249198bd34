"""Scores and score intervals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_rank.functions.vectors import box_corner, dot, norm

SLACK = 1e-12


def score(pos: Column, weights: Column, d: int | None = None) -> Column:
    return dot(pos, weights, d)


def ball_interval(center: Column, radius: Column, weights: Column, d: int | None = None) -> tuple[Column, Column]:
    """Least and largest score of a ball, for weights of any sign."""
    middle, spread = dot(center, weights, d), radius * norm(weights, d)
    return middle - spread, middle + spread


def box_interval(lo: Column, hi: Column, weights: Column) -> tuple[Column, Column]:
    return box_corner(lo, hi, weights, False), box_corner(lo, hi, weights, True)


def sample_interval(samples: DataFrame, prefs: DataFrame) -> DataFrame:
    """query_id, object_id, s_lo, s_hi from the samples themselves."""
    scored = samples.join(F.broadcast(prefs.select("query_id", "weights")), how="cross").withColumn("s", score(F.col("pos"), F.col("weights")))
    return scored.groupBy("query_id", "object_id").agg(F.min("s").alias("s_lo"), F.max("s").alias("s_hi"))


def monotone_interval(lo: Column, hi: Column, fn) -> tuple[Column, Column]:
    """Interval of a preference that grows in every coordinate: its values at two corners."""
    return fn(lo), fn(hi)


def valid(regions: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """Regions that can be ranked, and the others with the reason."""
    bad = F.exists("center", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    reason = (
        F.when(F.col("object_id").isNull(), "no id").when(F.col("center").isNull(), "no centre").when(F.size("center") != d, "wrong dimension").when(bad, "centre not finite")
        .when(F.col("radius").isNull() | F.isnan("radius") | (F.col("radius") == float("inf")), "radius not finite").when(F.col("radius") < 0, "negative radius")
    )
    marked = regions.withColumn("reason", reason)
    return marked.where("reason is null").drop("reason"), marked.where("reason is not null")


def intervals(regions: DataFrame, prefs: DataFrame, d: int | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per query and object: query_id, object_id, s_lo, s_hi and what is to be kept.

    ``prefs`` is a workload that a caller states (hundreds of rows), so it is broadcast.
    """
    lo, hi = ball_interval(F.col("center"), F.col("radius"), F.col("weights"), d)
    return regions.join(F.broadcast(prefs.select("query_id", "weights")), how="cross").select("query_id", "object_id", *keep, lo.alias("s_lo"), hi.alias("s_hi"))


def to_wide(regions: DataFrame, d: int) -> DataFrame:
    """Columns c1..cd in place of the array, so that file statistics cover each coordinate."""
    return regions.select("object_id", *[F.col("center")[j].alias(f"c{j + 1}") for j in range(d)], "radius")


def to_array(wide: DataFrame, d: int) -> DataFrame:
    return wide.select("object_id", F.array(*[f"c{j + 1}" for j in range(d)]).alias("center"), "radius")
